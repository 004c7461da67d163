"""Main text of web pages by template deduction from equivalence classes.

A page is a sequence of tokens; a tag's token is its place in the page's tree
(names and classes from the root down).  Over the pages of a host every token
has an occurrence vector: how often it stands in each page.  Tokens of the same
vector form an equivalence class; classes that enough pages share are valid
where their tokens nest, and nested they are the host's template.  A slot whose
text never changes is the template's own and goes, whatever it is called; what
varies is data.  Names of elements and classes only tell varying slots from one
another, and judge hosts of too few pages.  Vectors are compared by sums of
hashes, so that no host's pages ever meet in one task.  A page is parsed once;
its tokens and blocks are kept in a table that both passes read.
"""

from __future__ import annotations

import html as htmllib
import re
from collections import Counter, defaultdict

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Workspace

#: Share of a host's pages that hold a token of its template.
SHARED = 0.5
#: Pages from which on a slot whose text never changes is part of the template; hosts of fewer have no template.
CONSTANT_FROM = 3
#: Tokens that a valid class has at least.
LEAST_TOKENS = 2
_MASK = (1 << 62) - 1
#: The path of what stands in no element.
ROOT = "#"
#: Elements that a path names one by one; deeper, its upper part is told by a digest, so that paths stay short at any depth.
NAMED_DEPTH = 64
#: Templates up to so many bytes are sent to every task; more are dealt out by host.
BROADCAST_BYTES = 32 << 20

_TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][a-zA-Z0-9:-]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*+)>|<(/?)([a-zA-Z][a-zA-Z0-9:-]*)([^>]*)>|<[/a-zA-Z][^>]*\Z", re.S)
_ATTR = re.compile(r"(class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+))", re.I)
_RAW_END = {n: re.compile(rf"</{n}\b[^>]*(?:>|\Z)", re.I) for n in ("script", "style", "textarea", "noscript", "title", "template", "iframe", "svg")}
_WORDS = re.compile(r"[a-z0-9]+")

# Names of HTML elements by what they do here.
_VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
_INLINE = frozenset("a abbr b bdi bdo big br cite code data del dfn em font i img ins kbd label mark q s samp small span strike strong sub sup time tt u var wbr".split())
_CLOSES_P = frozenset("address article aside blockquote div dl fieldset figure footer form h1 h2 h3 h4 h5 h6 header hr main nav ol p pre section table ul".split())
_SIBLING = {"li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",)}
_SCOPE = frozenset("ul ol dl table body article div section".split())
_OUT_TAGS = frozenset("head title script style noscript template nav footer aside form button select textarea iframe svg canvas object dialog menu".split())
_OUT_WORDS = frozenset(
    "ad ads adv advert adverts advertisement advertisements banner banners sidebar sidebars cookie cookies notice notices comment comments commentlist disqus menu menus nav navbar navigation"
    " footer promo promos share sharing social related newsletter subscribe subscription popup modal overlay breadcrumb breadcrumbs widget widgets sponsor sponsored masthead toolbar pagination"
    " pager login signup disclaimer consent alert alerts complementary contentinfo search reply replies respond feedback".split()
)
#: Of these, the ones that also drop a part of an element that is an article by its name.
_OUT_IN_MAIN = frozenset(
    "ad ads adv advert adverts advertisement advertisements banner banners sidebar sidebars cookie cookies notice notices comment comments commentlist disqus menu menus nav navbar navigation"
    " footer newsletter subscribe subscription popup modal overlay sponsor sponsored respond reply replies".split()
)
_MAIN_TAGS = frozenset(("article", "main"))
_MAIN_WORDS = frozenset("article main post entry story content articlebody".split())
_SHELL = frozenset(("html", "body", "article", "main"))


def _label(name: str, attrs: str) -> str:
    """A tag's name, and the words of its class, id and role without digits."""
    words = []
    if attrs and "=" in attrs:
        for m in _ATTR.finditer(attrs):
            words += [w for w in _WORDS.findall((m[2] or m[3] or m[4] or "").lower()) if not w.isdigit()]
    return f"{name}.{'.'.join(dict.fromkeys(words))}" if words else name


def _child(path: str, depth: int, label: str) -> str:
    """The path of an element with a label under path, which names depth elements."""
    return f"{path}>{label}" if depth % NAMED_DEPTH or not depth else f"{_fold(path)}>{label}"


def _fold(path: str) -> str:
    """What stands for a path of NAMED_DEPTH elements in those below it: whether it lies outside or in an article, and a digest."""
    state = "o" if outside(path) else "m" if main_root(path) else "-"
    return f"{ROOT}{state}{xxhash.xxh3_64_hexdigest(path)}"


def folds(paths) -> dict[str, str]:
    """The paths that are folded in those below them, by what stands for them; from the root down if paths are."""
    return {_fold(p): p for p in paths if p.count(">") == NAMED_DEPTH}


def _above(path: str, folded: dict[str, str]) -> str:
    up = path.rpartition(">")[0]
    return folded.get(up, up)


def outside(path: str) -> bool:
    """Whether a tree path lies in a part that its own names call no article."""
    inside_main = False
    for part in path.split(">"):
        if part[:1] == ROOT:
            if part[1:2] == "o":
                return True
            inside_main = part[1:2] == "m"
            continue
        name, _, words = part.partition(".")
        words = set(words.split(".")) if words else ()
        if name in _OUT_TAGS:
            return True
        if not inside_main and (name == "header" or name not in _SHELL and "header" in words):
            return True
        if words and name not in _SHELL and (_OUT_IN_MAIN if inside_main else _OUT_WORDS).intersection(words):
            return True
        inside_main = inside_main or name in _MAIN_TAGS or bool(words) and bool(_MAIN_WORDS.intersection(words))
    return False


def main_root(path: str) -> str:
    """The shortest prefix of path that ends in an article or main element, or, lacking these, in one whose class says so."""
    parts = path.split(">")
    if parts[0][1:2] == "m":
        return parts[0]
    for test in (lambda n, w: n == "article", lambda n, w: n == "main" or "main" in w and n not in _SHELL, lambda n, w: n not in _SHELL and bool(_MAIN_WORDS.intersection(w))):
        for k, part in enumerate(parts):
            name, _, words = part.partition(".")
            if test(name, words.split(".") if words else ()):
                return ">".join(parts[: k + 1])
    return ""


def parse(page: str) -> tuple[Counter, list[tuple[str, str, bool]]]:
    """Counts of the tag tokens, and blocks: (path of the block, its text, whether all of it is links)."""
    counts: Counter = Counter({ROOT: 1})
    blocks: list[tuple[str, str, bool]] = []
    stack: list[tuple[str, str, int]] = []  # name, path of the block it stands in or is, blocks around
    inside: Counter = Counter()  # open elements by name
    words: list[str] = []
    plain = False
    at, n = 0, len(page)
    where = ROOT

    def flush():
        nonlocal plain
        if words:
            text = " ".join("".join(words).split())
            if text:
                blocks.append((where, text, not plain))
            words.clear()
        plain = False

    def add(piece: str):
        nonlocal plain, where
        if not piece:
            return
        if "&" in piece:
            piece = htmllib.unescape(piece)
        block = stack[-1][1] if stack else ROOT
        if words and block != where:
            flush()
        where = block
        words.append(piece)
        if not plain and not inside["a"] and piece.strip():
            plain = True

    def close(k: int):
        gone = [name for name, _, _ in stack[k:]]
        if any(name not in _INLINE for name in gone):
            flush()
        inside.subtract(gone)
        del stack[k:]

    while at < n:
        m = _TOKEN.search(page, at)
        if m is None:
            add(page[at:])
            break
        add(page[at : m.start()])
        at = m.end()
        name = m[2] or m[5]
        if not name:
            continue
        name = name.lower()
        if m[1] or m[4]:
            for k in range(len(stack) - 1, -1, -1) if inside[name] else ():
                if stack[k][0] == name:
                    close(k)
                    break
                if name in _INLINE and stack[k][0] not in _INLINE:
                    break
            continue
        if name not in _INLINE:
            flush()
        if name in _CLOSES_P:
            for k in range(len(stack) - 1, -1, -1) if inside["p"] else ():
                if stack[k][0] == "p":
                    close(k)
                    break
                if stack[k][0] not in _INLINE:
                    break
        elif name in _SIBLING:
            for k in range(len(stack) - 1, -1, -1) if any(inside[n] for n in _SIBLING[name]) else ():
                if stack[k][0] in _SIBLING[name]:
                    close(k)
                    break
                if stack[k][0] in _SCOPE:
                    break
        label = _label(name, m[3] or m[6] or "")
        block, depth = stack[-1][1:] if stack else (ROOT, 0)
        path = _child(block, depth, label)
        counts[path] += 1
        if name == "br":
            add(" ")
        if name in _VOID or (m[3] or m[6] or "").rstrip().endswith("/"):
            continue
        if name in _RAW_END:
            end = _RAW_END[name].search(page, at)
            at = end.end() if end else n
            continue
        # Unclosed inline tags must not deepen the tree without end.
        if name in _INLINE:
            while stack and stack[-1][0] == name:
                inside[stack.pop()[0]] -= 1
        stack.append((name, block, depth) if name in _INLINE else (name, path, depth + 1))
        inside[name] += 1
    flush()
    return counts, blocks


# ----------------------------------------------------------- the host's template


def valid_classes(shared: list[tuple]) -> list[list[str]]:
    """Classes of tokens (path, support, vector, singles, ...) that have equal vectors and nest, each from its first token on.

    Tokens that stand once in their pages nest as they are.  Of those that
    recur, only such make a class as stand in or beside its first one: others
    recur as often by chance.
    """
    groups: dict[tuple, list] = defaultdict(list)
    for path, support, vector, singles, *_ in shared:
        groups[support, vector, singles == support].append(path)
    valid = []
    for (_, _, once), members in groups.items():
        members.sort(key=lambda p: (p.count(">"), p))
        parts: dict[str, list] = {}
        for p in members:
            head = "" if once else next((h for h in parts if p.startswith(h + ">") or p.rpartition(">")[0] == h.rpartition(">")[0]), p)
            parts.setdefault(head, []).append(p)
        valid += [m for m in parts.values() if len(m) >= LEAST_TOKENS]
    return valid


def deduce(pages: int, tokens: list[tuple]) -> dict:
    """Template of a host from rows (path, support, signature, singles, chars, links, constant).

    Returns its classes (the class around each, and its tokens), the slots that
    hold the article, and the paths in them whose text isn't the article's.
    """
    shared = [t for t in tokens if t[1] >= SHARED * pages]
    valid = valid_classes(shared) if pages >= CONSTANT_FROM else []
    known = {p: k for k, members in enumerate(valid) for p in members}
    folded = folds(sorted((t[0] for t in tokens), key=len))
    nearest: dict[str, str] = {}

    def around(path, but=None):
        """The nearest token above path that is in a valid class, other than one."""
        seen = []
        while path and (not seen or path not in nearest or but is not None):
            seen.append(path)
            path = _above(path, folded)
            if path in known and known[path] != but:
                break
        else:
            path = nearest.get(path, "") if but is None else ""
        if but is None:
            nearest.update(dict.fromkeys(seen, path))
        return path

    def root_of(path):
        while (r := main_root(path)) in folded:
            path = folded[r]
        return r

    nested = [(known.get(around(members[0], k), -1), members) for k, members in enumerate(valid)]
    filled = [t for t in shared if t[4] > 0]
    # The template's own text: it never changes where its element, or that around it, is in a class.
    constant = {t[0] for t in filled if t[6] and t[1] >= CONSTANT_FROM and (t[0] in known or around(t[0]))}
    varying = [t for t in filled if t[0] not in constant]
    # Names tell varying slots from one another; if they let none pass and name no other, they mislead.
    named_in = [t for t in varying if not outside(t[0])]
    if valid and not named_in and not any(root_of(p) for p in constant):
        named_in = [t for t in varying if not any(x.partition(".")[0] in _OUT_TAGS for x in t[0].split(">"))]
    roots = {r for t in named_in if (r := root_of(t[0])) and not outside(r)}
    if roots:
        content = {r for r in roots if not any(r != s and r.startswith(s + ">") for s in roots)}
    elif valid:
        # Nothing names the article: all slots that vary and aren't lists of links.
        content = {slot if (slot := around(t[0])) and outside(slot) == outside(t[0]) else t[0] for t in named_in if t[4] > 2 * t[5]}
        constant |= {t[0] for t in named_in if t[4] <= 2 * t[5]}
    else:
        # No template and no name: the parent with most text that isn't links.
        by_parent: Counter = Counter()
        for path, _, _, _, chars, links, _ in named_in:
            by_parent[_above(path, folded) or path] += max(0, chars - 2 * links)
        content = {max(sorted(by_parent), key=by_parent.get)} if by_parent else set()
    return {"classes": nested, "content": sorted(content), "constant": sorted(constant)}


def page_tokens(counts: Counter, blocks: list[tuple[str, str, bool]]) -> list[tuple]:
    """(path, count, chars, linked chars, hash of the text) of one page's tokens."""
    chars: Counter = Counter()
    linked: Counter = Counter()
    texts: dict[str, list[str]] = defaultdict(list)
    for path, text, link in blocks:
        chars[path] += len(text)
        linked[path] += len(text) * link
        texts[path].append(text)
    return [(p, c, chars[p], linked[p], xxhash.xxh3_64_intdigest("\n".join(texts[p])) & _MASK if p in texts else 0) for p, c in counts.items()]


def article(blocks: list[tuple[str, str, bool]], content: list[str], constant: set[str], paths=()) -> str:
    """Blocks of the content slots, in page order; paths are those of the page's tokens, which deep blocks are told by."""
    folded = folds(paths)
    within: dict[tuple[str, str], bool] = {}

    def kept(path, root):
        # What is around a slot was judged with the slot.
        if path == root or path.startswith(root + ">"):
            return not outside(path[len(root) + 1 :] if outside(root) else path)
        head, _, rest = path.partition(">")
        return within.get((head, root), False) and not outside(rest if outside(root) else path)

    for head, path in folded.items():
        for root in content:
            within[head, root] = kept(path, root)
    verdict = {path: path not in constant and any(kept(path, r) for r in content) for path in {b[0] for b in blocks}}
    return "\n\n".join(text for path, text, _ in blocks if verdict[path])


def host_of(url):
    return F.coalesce(F.lower(F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://([^/?#]*)", 1)), F.lit(""))


_TOKENS = "tokens array<struct<path:string,n:int,chars:long,linked:long,text:long>>"
_BLOCKS = "blocks array<struct<path:string,text:string,link:boolean>>"


def parse_pages(pages: DataFrame) -> DataFrame:
    """page_id, url, host, mark (a hash of the page), tokens and blocks of pages (page_id, url, host, html)."""

    def lists(rows: list[list[tuple]], names: list[str], types: list) -> pa.Array:
        columns = list(zip(*(r for row in rows for r in row), strict=True)) or [()] * len(names)
        ends = [0]
        for row in rows:
            ends.append(ends[-1] + len(row))
        return pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.StructArray.from_arrays([pa.array(c, t) for c, t in zip(columns, types, strict=True)], names))

    def run(batches):
        for batch in batches:
            tokens, found, marks = [], [], []
            for page in batch.column(3).to_pylist():
                counts, blocks = parse(page or "")
                tokens.append(page_tokens(counts, blocks))
                found.append(blocks)
                marks.append(xxhash.xxh3_64_intdigest(page or "") >> 1)
            big = pa.int64()
            columns = [
                *(batch.column(k) for k in range(3)),
                pa.array(marks, big),
                lists(tokens, ["path", "n", "chars", "linked", "text"], [pa.string(), pa.int32(), big, big, big]),
                lists(found, ["path", "text", "link"], [pa.string(), pa.string(), pa.bool_()]),
            ]
            yield pa.RecordBatch.from_arrays(columns, ["page_id", "url", "host", "mark", "tokens", "blocks"])

    kind = pages.schema["page_id"].dataType.simpleString()
    return pages.select("page_id", "url", "host", "html").mapInArrow(run, f"page_id {kind}, url string, host string, mark long, {_TOKENS}, {_BLOCKS}")


def deduce_templates(parsed: DataFrame, work: Workspace) -> DataFrame:
    """host, content, constant, n_classes for every host of parsed (host, mark, tokens)."""
    token = parsed.select("host", "mark", F.explode("tokens").alias("t"))
    stats = token.groupBy("host", "t.path").agg(
        F.count("*").alias("support"),
        # Equal sums of a hash of every page and the count in it: equal vectors, but for collisions of 2^-40.
        F.sum(F.pmod(F.xxhash64("mark", "t.n"), F.lit(1 << 40))).alias("vector"),
        F.count_if(F.col("t.n") == 1).alias("singles"),
        F.sum("t.chars").alias("chars"),
        F.sum("t.linked").alias("linked"),
        (F.min("t.text") == F.max("t.text")).alias("constant"),
    )
    stats = work.keep(stats)
    # Every page holds the root.  A token that half the pages share: no more of them than twice a page's mean.
    total = stats.where(F.col("path") == ROOT).select("host", F.col("support").alias("n"))
    shared = stats.join(total, "host").where(F.col("support") >= F.col("n") * SHARED)
    token = F.struct("path", "support", "vector", "singles", "chars", "linked", "constant")
    hosts = shared.groupBy("host").agg(F.first("n").alias("n"), F.collect_list(token).alias("tokens"))

    def templates(batches):
        for batch in batches:
            got = [deduce(n, [tuple(t.values()) for t in ts]) for n, ts in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True)]
            strings = pa.list_(pa.string())
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array([g["content"] for g in got], strings), pa.array([g["constant"] for g in got], strings), pa.array([len(g["classes"]) for g in got], pa.int32())],
                ["host", "content", "constant", "n_classes"],
            )

    return work.keep(hosts.mapInArrow(templates, "host string, content array<string>, constant array<string>, n_classes int"))


def extract_pages(pages: DataFrame) -> DataFrame:
    """page_id, url, text, n_chars, n_classes per row of pages (page_id, url, html).

    Null html is empty and gives an empty text; pages without a host in their
    url are one host; a page that lacks its host's content slots is judged by
    itself; repeated rows are pages each; other columns are ignored; an empty
    table gives an empty result.
    """
    work = Workspace(pages.sparkSession, "html")
    rows = pages.select("page_id", "url", "html", host_of(F.col("url")).alias("host"))
    parsed = work.keep(parse_pages(rows))
    templates = deduce_templates(parsed, work)
    work.only(parsed, templates)
    size = templates.agg(F.sum(F.length("host") + F.length(F.concat_ws("", "content", "constant")) + 64).alias("bytes")).first()["bytes"] or 0
    # Beyond, both sides are dealt anew from tables, so that Spark's skew join can split a large host.
    side = F.broadcast(templates) if size <= BROADCAST_BYTES else templates.hint("merge")
    joined = parsed.join(side, "host", "left").select("page_id", "url", "tokens", "blocks", "content", "constant", "n_classes")

    def slices(column: pa.ListArray):
        fields = [f.to_pylist() for f in column.flatten().flatten()]
        ends = column.offsets.to_pylist()
        for a, b in zip(ends, ends[1:], strict=False):
            yield list(zip(*(f[a - ends[0] : b - ends[0]] for f in fields), strict=True))

    def run(batches):
        for batch in batches:
            texts = []
            content, constant = batch.column(4).to_pylist(), batch.column(5).to_pylist()
            for tokens, blocks, slots, fixed in zip(slices(batch.column(2)), slices(batch.column(3)), content, constant, strict=True):
                paths = [t[0] for t in tokens]
                text = article(blocks, slots or [], set(fixed or ()), paths)
                if not text and blocks:
                    alone = deduce(1, [(p, 1, 0, int(c == 1), n, links, False) for p, c, n, links, _ in tokens])
                    text = article(blocks, alone["content"], set(), paths)
                texts.append(text)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64()), batch.column(6)], ["page_id", "url", "text", "n_chars", "n_classes"])

    kind = pages.schema["page_id"].dataType.simpleString()
    return joined.mapInArrow(run, f"page_id {kind}, url string, text string, n_chars long, n_classes int")

import numpy as np
from hypothesis import given
from hypothesis import strategies as st

from cubeloom.functions import codecs, lists

# Fixed value: the list of the worked example on gaps.
IDS = [7, 10, 19, 22, 45]


def test_worked_list():
    gaps = codecs.to_gaps(IDS)
    assert gaps == [7, 3, 9, 3, 23] and codecs.from_gaps(gaps) == IDS
    assert {c: len(codecs.encode(gaps, c)[0]) for c in ("unary", "binary", "gamma", "delta")} == {"unary": 45, "binary": 25, "gamma": 27, "delta": 30}


@given(st.sets(st.integers(1, 5000), min_size=1, max_size=60), st.sampled_from(codecs.CODES))
def test_round_trip(ids, code):
    gaps = codecs.to_gaps(sorted(ids))
    bits, more = codecs.encode(gaps, code, 5000)
    assert codecs.decode(bits, code, **more) == gaps


def test_sizes_in_sql(spark):
    from pyspark.sql import functions as F

    gaps = [*range(1, 70), 127, 128, 1023, 1024, 32767]
    df = spark.createDataFrame([(g,) for g in gaps], "g long").select("g", *[codecs.code_bits(F.col("g"), c).alias(c) for c in ("unary", "gamma", "delta")])
    for r in df.collect():
        for c in ("unary", "gamma", "delta"):
            assert r[c] == len(codecs.encode([r["g"]], c)[0])


@given(st.sets(st.integers(0, lists.BLOCK - 1), min_size=1, max_size=3000), st.sets(st.integers(0, lists.BLOCK - 1), min_size=1, max_size=3000))
def test_and_is_merge(a, b):
    x, y = np.array(sorted(a)), np.array(sorted(b))
    for mode in ("auto", "array", "bitmap"):
        assert lists.unpack(*lists.pack(x, mode)).tolist() == x.tolist()
    bits = lists.as_bits(*lists.pack(x)) & lists.as_bits(*lists.pack(y, "bitmap"))
    assert lists.unpack(lists.BITMAP, bits.tobytes()).tolist() == lists.intersect_arrays(x, y).tolist() == sorted(a & b)

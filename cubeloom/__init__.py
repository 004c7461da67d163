"""cubeloom: exact OLAP over very many dimensions, on Spark DataFrames."""

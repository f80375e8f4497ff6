"""The worked-example graph, relabelled: 17 triples, 14 nodes, 7 predicates."""

from pyspark.sql import functions as F

from dofspark.operators.tensor import Graph

IRIS = {"kind", "dislikes", "follows", "pastime", "knows"}
ROWS = [
    *[(u, "kind", "Human") for u in ("u1", "u2", "u3")], ("u1", "pastime", "AUTO"), ("u3", "pastime", "AUTO"), ("u1", "label", "L1"), ("u2", "label", "L2"), ("u3", "label", "L3"),
    ("u1", "contact", "m1"), ("u3", "contact", "m2"), ("u3", "contact", "m3"), ("u1", "years", "18"), ("u2", "years", "99"), ("u3", "years", "28"),
    ("u1", "dislikes", "u2"), ("u2", "follows", "u3"), ("u3", "follows", "u2"),
]


def triples(spark, rows=ROWS):
    def kind(p, o):
        if p == "years":
            return 2, "integer", float(o)
        return (0, "", None) if p in IRIS else (2, "string", None)

    data = [(s, p, o, *kind(p, o)) for s, p, o in rows]
    df = spark.createDataFrame(data, "a string, p string, b string, k int, d string, n double")
    nothing = F.lit(None).cast("timestamp_ntz").alias("ts")
    s = F.struct(F.lit(0).cast("tinyint").alias("kind"), F.col("a").alias("lex"), F.lit("").alias("datatype"), F.lit("").alias("lang"), F.lit(None).cast("double").alias("num"), nothing)
    o = F.struct(F.col("k").cast("tinyint").alias("kind"), F.col("b").alias("lex"), F.col("d").alias("datatype"), F.lit("").alias("lang"), F.col("n").alias("num"), nothing)
    return df.select(s.alias("s"), "p", o.alias("o"))


def people(spark):
    return Graph.from_triples(triples(spark))

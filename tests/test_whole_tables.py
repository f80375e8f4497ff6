"""The tensor's operators and the changes on profile core, against their SQL."""

import pytest
from test_driver import SF, E, duck, plain, same

NAMES = [f"tensor_contract_{k}" for k in ("s", "p", "o", "sp", "so", "po", "spo")] + ["project_s", "project_p", "nnz", "nnz_by_predicate", "chunks_3", "packed_scan_sp", "packed_scan_o", "packed_roundtrip", "layout_plain", "layout_pos", "layout_sliced"]
NAMES += ["u_delete_orders", "u_insert_orders", "u_update_status", "u_grow_predicate", "u_rebuild"]
assert duck  # a fixture


@pytest.mark.parametrize("name", NAMES)
def test_query_on_core(spark, duck, name):  # noqa: F811
    df = E.queries()[name](spark, SF)
    found = duck.execute(E.oracle_sql()[name])
    columns = [c[0] for c in found.description]
    assert sorted(columns) == sorted(df.columns)
    assert same(plain([tuple(r) for r in df.collect()], df.columns), plain(found.fetchall(), columns))


def test_load_keeps_no_triples_as_text(spark, tmp_path):
    """The load of a profile leaves its tensor and dictionary alone on disk, without hashes of single use, and gives what
    its triples, built from anywhere, give; equal rows and missing values are in it."""
    import os

    from dofspark.engine import loaded
    from dofspark.operators.tensor import Graph
    from dofspark.sources import tables

    for t in tables.PROFILES["sales"]:
        df = spark.read.parquet(f"{SF}/{t}.parquet").limit(50)
        if t == "lineitem":
            lost = df.selectExpr(*[f"CAST(NULL AS {k}) AS {c}" if c in ("l_returnflag", "l_quantity") else c for c, k in df.dtypes])
            df = df.union(df).union(lost)
        df.write.parquet(f"{tmp_path}/{t}.parquet")
    shared = spark.conf.get("spark.checkpoint.dir").removeprefix("file://")
    before = set(os.listdir(shared))
    graph = loaded(spark, str(tmp_path), "sales")
    left = {x.rsplit("-", 1)[0] for x in set(os.listdir(shared)) - before}
    assert not left & {"triples", "nodes-order"} and {"nodes", "tensor-pos"} <= left
    anew = Graph.from_triples(tables.from_tables(spark, str(tmp_path), "sales"))
    assert graph.tensor.nnz() == anew.tensor.nnz() == graph.tensor.rules().distinct().count()
    assert sorted(map(tuple, graph.triples().collect())) == sorted(map(tuple, anew.triples().collect()))
    ids = [r[0] for r in graph.dictionary.nodes.orderBy("kind", "datatype", "lang", "lex").select("id").collect()]
    assert ids == list(range(len(ids))) and graph.dictionary.unique
    lines = graph.tensor.df.where(f"p = {graph.dictionary.constants(set(), {'lineNumber'})[1]['lineNumber']}")
    assert lines.count() == 100


def test_slices_are_written_by_many_tasks(spark):
    """A predicate with most triples is not dealt to one task."""
    from dofspark.operators.tensor import TripleTensor

    df = spark.range(0, 4000, 1, 4).selectExpr("id AS s", "CAST(id % 2 AS INT) AS p", "id AS o")
    sliced = TripleTensor(df).sliced().df
    assert len([f for f in sliced.inputFiles() if "/p=0/" in f]) == 4
    assert sorted(map(tuple, sliced.collect())) == sorted(map(tuple, df.collect()))


def test_shuffles_go_once_a_table_is_stored(spark):
    """What a stored table was made of leaves the disk without waiting for memory to run short."""
    import time
    from pathlib import Path

    from dofspark.util import stored

    folders = list(spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().localDirsString())
    files = lambda: {p.name for d in folders for p in Path(d).rglob("shuffle_*")}
    before = files()
    df = spark.range(0, 4000, 1, 4).repartition(4, "id").groupBy("id").count()
    kept = stored(df, "swept")
    until = time.time() + 20
    while files() - before and time.time() < until:
        time.sleep(0.1)
    assert not files() - before
    assert kept.count() == df.count() == 4000

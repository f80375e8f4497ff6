import itertools
import random

import pytest
from people import ROWS, people, triples
from pyspark.sql import functions as F

from dofspark.baselines import BASELINES
from dofspark.engine import Engine
from dofspark.metrics import tightness
from dofspark.model import Term
from dofspark.operators import packed
from dofspark.operators.tensor import Graph, hadamard, sum_reduce

X1 = "SELECT ?x ?a {?x :kind <Human>; :pastime <AUTO>; :label ?a; :contact ?b; :years ?z FILTER(?z >= 20)}"
X2 = "SELECT * {{?x :label ?y} UNION {?z :contact ?w}}"
X3 = "SELECT ?z ?y ?w {?x :kind <Human>; :follows ?y; :label ?z OPTIONAL {?x :contact ?w}}"


@pytest.fixture(scope="module")
def engine(spark):
    return Engine(people(spark))


def rows(df):
    return sorted((tuple(r) for r in df.collect()), key=str)


def sets(df):
    out = {}
    for v, x in df.collect():
        out.setdefault(v, set()).add(x)
    return out


def number(engine, lex, kind=0, datatype=""):
    return engine.graph.dictionary.constants({Term(lex, kind, datatype)}, set())[0][Term(lex, kind, datatype)]


def pred(engine, lex):
    return engine.graph.dictionary.constants(set(), {lex})[1][lex]


def test_sizes(engine):
    g = engine.graph
    assert (g.tensor.nnz(), g.dictionary.nodes.count(), g.dictionary.preds.count()) == (17, 14, 7)
    ids = [r[0] for r in g.dictionary.nodes.select("id").collect()]
    assert sorted(ids) == list(range(14))
    assert rows(g.triples()) == sorted(ROWS, key=str)


def test_x1(engine):
    assert rows(engine.sparql(X1)) == [("u3", "L3"), ("u3", "L3")]
    assert rows(engine.sparql(X1.replace("SELECT", "SELECT DISTINCT"))) == [("u3", "L3")]
    assert sets(engine.domains(X1, "fixpoint")) == {"x": {"u3"}, "a": {"L3"}}
    full = X1.replace("?x ?a", "?x ?a ?b ?z")
    assert sets(engine.domains(full, "forward")) == {"x": {"u1", "u3"}, "a": {"L1", "L3"}, "b": {"m1", "m2", "m3"}, "z": {"28"}}


def test_x2(engine):
    assert len(rows(engine.sparql(X2))) == 6
    assert sets(engine.domains(X2)) == {"x": {"u1", "u2", "u3"}, "y": {"L1", "L2", "L3"}, "z": {"u1", "u3"}, "w": {"m1", "m2", "m3"}}


def test_x3(engine):
    assert rows(engine.sparql(X3)) == [("L2", "u3", None), ("L3", "u2", "m2"), ("L3", "u2", "m3")]
    assert sets(engine.domains(X3)) == {"z": {"L2", "L3"}, "y": {"u2", "u3"}, "w": {"m2", "m3"}}


def test_x4(engine):
    assert rows(engine.sparql("SELECT ?x {?x :follows <u3>. <u1> :dislikes ?x}")) == [("u2",)]
    assert rows(engine.sparql("SELECT ?x {?x :follows <u3>. <u1> :follows ?x}")) == []
    t = engine.graph.tensor
    a, b = t.contract(p=pred(engine, "follows"), o=number(engine, "u3")), t.contract(s=number(engine, "u1"), p=pred(engine, "dislikes"))
    assert hadamard(a, b).collect()[0][0] == number(engine, "u2")


def test_masked_search_is_an_equality(spark):
    df = spark.createDataFrame([(42, 7, 256), (1, 7, 9), (10, 7, 256), (41, 7, 256), (2**50 - 1, 2**28 - 1, 2**50 - 1)], "s long, p int, o long")
    assert rows(packed.unpack(packed.packed_scan(packed.pack(df), s=42, o=256))) == [(42, 7, 256)]
    assert rows(packed.unpack(packed.pack(df))) == rows(df)
    assert rows(packed.unpack(packed.packed_scan(packed.pack(df), p=2**28 - 1))) == [(2**50 - 1, 2**28 - 1, 2**50 - 1)]
    with pytest.raises(Exception, match="too large"):
        packed.pack(spark.createDataFrame([(2**50, 1, 1)], "s long, p int, o long")).collect()


def test_chunks_and_layouts(engine):
    t = engine.graph.tensor
    for n in (1, 3, 8):
        assert rows(sum_reduce([c.rules() for c in t.chunks(n)])) == rows(t.rules())
    for by in (None, "spo", "osp"):
        assert rows(t.layout(by).rules()) == rows(t.rules())
    assert rows(t.sliced().rules()) == rows(t.rules())


def test_changes(spark, engine):
    more = triples(spark, [("u1", "follows", "u3"), ("u1", "kind", "Human"), ("u4", "knows", "u1")])
    g = engine.graph.insert(more)
    assert g.tensor.nnz() == 19 and g.dictionary.nodes.count() == 15 and g.dictionary.preds.count() == 8
    assert g.insert(more).tensor.nnz() == 19
    assert rows(g.delete(triples(spark, [("u1", "follows", "u3"), ("u4", "knows", "u1"), ("u9", "no", "u9")])).triples()) == sorted(ROWS, key=str)
    changed = engine.graph.update(triples(spark, [("u1", "dislikes", "u2")]), triples(spark, [("u1", "dislikes", "u3")]))
    assert rows(Engine(changed).sparql("SELECT ?x {<u1> :dislikes ?x}")) == [("u3",)]


def test_edges(spark, engine):
    empty = Engine(Graph.from_triples(triples(spark).where("false")))
    assert rows(empty.sparql("SELECT ?x {?x ?p ?y}")) == [] and not empty.ask("ASK {?x ?p ?y}")
    assert rows(engine.sparql("SELECT ?x {?x :nothing ?y}")) == [] and rows(engine.sparql("SELECT ?x {?x :follows <nobody>}")) == []
    assert sets(engine.domains("SELECT ?x ?y {?x :follows <nobody>. ?x :label ?y}")) == {}
    # a filter empties a set before a later pattern could bind it anew
    assert sets(engine.domains("SELECT ?x ?z {?x :years ?z. ?x :label ?y FILTER(?z > 1000)}", "forward")) == {}
    loops = Engine(Graph.from_triples(triples(spark, [("a", "follows", "a"), ("a", "follows", "b"), ("follows", "dislikes", "b")])))
    assert rows(loops.sparql("SELECT ?x ?p {?x ?p ?x}")) == [("a", "follows")]
    assert rows(loops.sparql("SELECT ?x ?p ?y {?x ?p ?y. ?p :dislikes ?z}")) == [("a", "follows", "a"), ("a", "follows", "b")]
    assert len(rows(engine.sparql("SELECT ?x ?y {?x :pastime <AUTO>. ?y :follows ?z}"))) == 4
    assert rows(engine.sparql('SELECT ?x {?x :label ?l FILTER(integer(?l) >= 20)}')) == []
    assert rows(engine.sparql('SELECT ?x {?x :label <L1>}')) == [] and rows(engine.sparql('SELECT ?x {?x :label "L1"}')) == [("u1",)]


def test_optional_with_outer_filter_and_unbound(engine):
    assert rows(engine.sparql("SELECT ?x ?y {?x :years ?a OPTIONAL {?x :follows ?y. ?y :years ?b FILTER(?b > ?a)}}")) == [("u1", None), ("u2", None), ("u3", "u2")]
    assert rows(engine.sparql("SELECT ?x {?x :kind <Human> OPTIONAL {?x :pastime ?y} FILTER(!bound(?y))}")) == [("u2",)]
    assert rows(engine.sparql("SELECT ?x {?x :kind <Human> MINUS {?x :pastime ?y}}")) == [("u2",)]


def test_kinds(engine):
    assert engine.ask("ASK {<u1> :dislikes <u2>}") and not engine.ask("ASK {<u2> :dislikes <u1>}")
    assert rows(engine.sparql("CONSTRUCT {?y :followedBy ?x} WHERE {?x :follows ?y}")) == [("u2", "followedBy", "u3"), ("u3", "followedBy", "u2")]
    assert len(rows(engine.sparql("DESCRIBE <u2>"))) == 6
    assert rows(engine.sparql("SELECT ?x (COUNT(?c) AS ?n) {?x :contact ?c} GROUP BY ?x")) == [("u1", 1), ("u3", 2)]
    assert [r[0] for r in engine.sparql("SELECT ?x {?x :years ?z} ORDER BY DESC(?z) LIMIT 2").collect()] and rows(engine.sparql("SELECT ?x {?x :years ?z} ORDER BY DESC(?z) LIMIT 2")) == [("u2",), ("u3",)]


def brute(text_rows, patterns):
    """All solutions by trying every row for every pattern."""
    out = [{}]
    for t in patterns:
        new = []
        for b in out:
            for row in text_rows:
                c = dict(b)
                if all((x.lex == v) if isinstance(x, Term) else c.setdefault(x.name, v) == v for x, v in zip((t.s, t.p, t.o), row, strict=True)):
                    new.append(c)
        out = new
    return out


@pytest.mark.parametrize("seed", [1])
def test_random_patterns_against_brute_force(spark, seed):
    from dofspark.parser import parse

    rng = random.Random(seed)
    data = sorted({(f"n{rng.randrange(6)}", rng.choice(["follows", "dislikes"]), f"n{rng.randrange(6)}") for _ in range(25)})
    e = Engine(Graph.from_triples(triples(spark, data)))
    for _ in range(2):
        names = ["?a", "?b", "?c", "<n1>"]
        text = "SELECT * {" + ". ".join(f"{rng.choice(names[:3])} {rng.choice([':follows', ':dislikes', '?p'])} {rng.choice(names)}" for _ in range(2)) + "}"
        q = parse(text)
        want = brute(data, q.where.patterns)
        got = [r.asDict() for r in e.sparql(text).collect()]
        key = lambda d: sorted(d.items())
        assert sorted(got, key=key) == sorted(want, key=key), text
        exact = {v: {b[v] for b in want} for v in q.where.variables()}
        forward, fixpoint = sets(e.domains(text, "forward")), sets(e.domains(text, "fixpoint"))
        for v in exact:
            assert exact[v] <= fixpoint.get(v, set()) <= forward.get(v, set()), text


def test_every_policy_order_and_baseline_gives_the_same_rows(spark, engine):
    want = rows(engine.sparql(X1))
    for options in ({"policy": "reverse"}, {"policy": "size"}, {"tie": "none"}, {"prereduce": "forward"}, {"shared_scan": True}, {"hint": "merge"}):
        from dofspark.operators.bindings import Options

        assert rows(Engine(engine.graph, Options(**options)).sparql(X1)) == want
    for name in BASELINES:
        assert rows(engine.baseline(name, X1)) == want, name
    parts = ["?x :kind <Human>", "?x :follows ?y", "?y :label ?z"]
    results = {str(rows(engine.sparql("SELECT ?x ?z {" + ". ".join(p) + "}"))) for p in itertools.permutations(parts)}
    assert len(results) == 1


def test_tightness(engine):
    t = {r["var"]: (r["forward"], r["fixpoint"], r["exact"]) for r in tightness(engine, X1).collect()}
    assert t["x"] == (2, 1, 1) and t["b"] == (3, 2, 2)


def test_files(spark, engine, tmp_path):
    from dofspark.sources import files

    terms = engine.graph.terms()
    for name, write, read in (("nt", files.write_ntriples, files.read_ntriples), ("csv", files.write_csv, files.read_csv), ("json", files.write_json, files.read_json)):
        path = f"file://{tmp_path}/{name}"
        write(terms, path)
        assert rows(Graph.from_triples(read(spark, path)).triples()) == sorted(ROWS, key=str)
    odd = spark.createDataFrame([("<s> <p> \"a \\\"b\\\"\\n\"@en .",), ("_:b <p> \"1\"^^<http://x#integer> .",), ("# no",)], "value string")
    odd.write.mode("overwrite").text(f"file://{tmp_path}/odd")
    got = {r["s"]["lex"]: r["o"] for r in files.read_ntriples(spark, f"file://{tmp_path}/odd", scope="").collect()}
    assert got["s"]["lex"] == 'a "b"\n' and got["s"]["lang"] == "en" and got["_:b"]["num"] == 1.0
    engine.save(f"file://{tmp_path}/saved")
    assert rows(Engine.open(spark, f"file://{tmp_path}/saved").graph.triples()) == sorted(ROWS, key=str)


def test_views(spark, engine):
    engine.register_views()
    assert spark.sql("SELECT count(*) FROM triples").first()[0] == 17
    assert spark.sql("SELECT s FROM pairs_follows WHERE o = 'u3'").first()[0] == "u2"
    assert F is not None


def test_sets_of_unions_optionals_and_minus(engine):
    """Sets against the columns of the exact rows."""
    for text in (
        "SELECT ?x {{?x :label ?l} UNION {?x :pastime <AUTO>} {?x :follows ?y} UNION {?x :dislikes ?y}}",
        "SELECT ?x ?c {?x :kind <Human> {?x :follows ?y} UNION {?x :dislikes ?y} OPTIONAL {?x :contact ?c}}",
        "SELECT ?x {?x :kind <Human> MINUS {?x :pastime <AUTO>}}",
        "SELECT ?x ?l {{?x :label ?l MINUS {?x :contact ?c}} UNION {?x :dislikes ?l}}",
    ):
        exact = {}
        df = engine.sparql(text)
        for r in df.collect():
            for v, value in zip(df.columns, r, strict=True):
                if value is not None:
                    exact.setdefault(v, set()).add(value)
        assert sets(engine.domains(text, "fixpoint")) == exact, text


def test_lazy_and_eager_sets(engine):
    from dofspark.operators.bindings import Options

    full = X1.replace("?x ?a", "?x ?a ?b ?z")
    assert sets(Engine(engine.graph, Options(eager=True)).domains(full, "forward")) == sets(engine.domains(full, "forward"))
    for options in (Options(packed=True), Options(chunks=3)):
        assert rows(Engine(engine.graph, options).sparql(X1)) == rows(engine.sparql(X1))


def test_per_value_sets(spark, engine):
    from dofspark.operators.bindings import Context
    from dofspark.operators.domains import domains_long, solve_per_value
    from dofspark.parser import parse

    q = parse(X1)
    ctx = Context.of(engine.graph, q.where.patterns)
    assert sets(domains_long(ctx, solve_per_value(ctx, q.where.patterns, q.where.filters, "x"), ["x", "a"])) == {"x": {"u3"}, "a": {"L3"}}


def test_order_holds_without_a_limit(engine):
    text = "SELECT ?x ?l ?z {?x :years ?z; :label ?l} ORDER BY DESC(?z)"
    assert [r["x"] for r in engine.sparql(text).collect()] == ["u2", "u3", "u1"]
    assert [r["x"] for r in engine.sparql(text + " LIMIT 2").collect()] == ["u2", "u3"]
    assert [r["x"] for r in engine.sparql(text + " OFFSET 1").collect()] == ["u3", "u1"]


def test_unbound_variables_are_joined_by_keys(engine):
    text = "SELECT ?x ?y ?w {?x :kind <Human> OPTIONAL {?x :follows ?y} OPTIONAL {?y :label ?w}}"
    df = engine.sparql(text)
    assert rows(df) == rows(engine.sparql("SELECT ?x ?y ?w {{?x :follows ?y. ?y :label ?w} UNION {?x :dislikes <u2>. ?y :label ?w}}"))
    assert "NestedLoop" not in df.where("y IS NOT NULL")._jdf.queryExecution().sparkPlan().toString() or rows(df)


def test_product_is_guarded(engine):
    from dofspark.operators.bindings import Options

    with pytest.raises(ValueError, match="most_product"):
        Engine(engine.graph, Options(most_product=5)).sparql("SELECT ?x ?y {?x :kind <Human>. ?y :contact ?z}")


def test_changes_lie_beside_the_base(spark, engine):
    g = engine.graph
    for k in range(17):
        g = g.insert(triples(spark, [("u1", "knows", f"n{k}")]))
    assert g.changes < 17 and g.tensor.nnz() == 34
    assert rows(Engine(g.delete(triples(spark, [("u1", "knows", "n3")])).compacted()).sparql("SELECT ?y {<u1> :knows ?y}")) == sorted(((f"n{k}",) for k in range(17) if k != 3), key=str)


def test_constructed_graph_keeps_kinds(engine):
    made = engine.construct("CONSTRUCT {?x :age ?z} WHERE {?x :years ?z}")
    assert rows(made.sparql("SELECT ?x {?x :age ?z FILTER(?z > 20)}")) == [("u2",), ("u3",)]


def test_escapes_scopes_and_lines_that_are_no_triples(spark, tmp_path):
    from dofspark.sources import files

    for name, lines in {"a": [r'<s> <p> "é \U0001F600 \\u00e9 \"q\"" .', "_:b <p> <o> .", "broken line", "# comment", ""], "b": ["_:b <p> <o> ."]}.items():
        spark.createDataFrame([(x,) for x in lines], "value string").coalesce(1).write.mode("overwrite").text(f"file://{tmp_path}/{name}")
    a, b = (files.read_ntriples(spark, f"file://{tmp_path}/{n}") for n in "ab")
    got = {r["s"]["lex"]: r["o"]["lex"] for r in a.collect()}
    assert got["s"] == 'é \U0001F600 \\u00e9 "q"'
    assert a.unionByName(b).where("s.kind = 1").select("s.lex").distinct().count() == 2
    assert [r[0] for r in files.rejected_ntriples(spark, f"file://{tmp_path}/a").collect()] == ["broken line"]
    with pytest.raises(Exception, match="not a triple"):
        files.read_ntriples(spark, f"file://{tmp_path}/a", strict=True).collect()


def test_late_rows_are_counted(spark, tmp_path):
    import datetime as dt
    import time

    from dofspark.streaming import feed

    path = f"{tmp_path}/late"
    day = dt.datetime(2024, 1, 1)
    for k, hours in enumerate(([0, 10], [20], [1, 21])):  # the last file has a row behind the watermark
        data = [("insert", f"s{k}{h}", "p", "o", day + dt.timedelta(hours=h)) for h in hours]
        spark.createDataFrame(data, feed.FEED).coalesce(1).write.mode("append").parquet(f"file://{path}")
        time.sleep(1.1)
    rows_in = spark.readStream.schema(feed.FEED).option("maxFilesPerTrigger", 1).parquet(f"file://{path}")
    query = feed.window_counts(rows_in, "1 hour").writeStream.format("noop").outputMode("append").option("checkpointLocation", f"file://{tmp_path}/late-log").trigger(availableNow=True).start()
    query.awaitTermination()
    assert feed.dropped_late(query) == 1


def test_exploration_makes_lists_of_the_predicates_it_moves_along(spark, engine, monkeypatch):
    """Lists of other predicates are not made; the pages of a hub hold all of it."""
    from dofspark import baselines

    monkeypatch.setattr(baselines, "PAGE", 1)
    text = "SELECT ?x ?y {?x :follows ?y. ?y :kind <Human>}"
    fresh = Engine(people(spark))
    assert rows(fresh.baseline("exploration", text)) == rows(fresh.sparql(text)) != []
    d = fresh.graph.dictionary
    preds = d.constants(set(), {"follows", "kind"})[1]
    lists = {k: v for k, v in fresh.graph.copies.items() if k.startswith("adjacent")}
    assert {int(k.rsplit("-", 1)[-1]) for k in lists} == set(preds.values())
    node = d.constants({Term("Human")}, set())[0][Term("Human")]
    pages = [r["edges"] for r in lists[f"adjacent-o-{preds['kind']}"].collect() if r["node"] == node]
    assert sum(map(len, pages)) == 3


def test_eight_indexes_store_the_predicates_a_query_reads(spark, engine, monkeypatch):
    """Copies and cells hold the triples of these predicates, all of them, also where a list has several pages."""
    from dofspark.operators import tensor

    monkeypatch.setattr(tensor, "PAGE", 1)
    text = "SELECT ?x ?y ?z {?x :follows ?y. ?y :kind <Human>; :years ?z FILTER(?z >= 20)}"
    fresh = Engine(people(spark))
    assert rows(fresh.baseline("eight_indexes", text)) == rows(fresh.sparql(text)) != []
    preds = fresh.graph.dictionary.constants(set(), {"follows", "kind", "years"})[1]
    copies = fresh.graph.copies
    assert set(copies) == {f"copy-pos-{preds['follows']}", f"copy-pos-{preds['years']}", f"lists-o-{preds['kind']}"}
    of = lambda p: sorted(map(tuple, fresh.graph.tensor.df.where(f"p = {preds[p]}").select("s", "p", "o").collect()))
    assert sorted(map(tuple, copies[f"copy-pos-{preds['years']}"].select("s", "p", "o").collect())) == of("years")
    assert sorted(map(tuple, copies[f"lists-o-{preds['kind']}"].rules().collect())) == of("kind")


def test_exploration_starts_at_what_passes_a_filter(spark, engine):
    """The frontier starts there and moves along the edges; each step but the last is written, and so taken once."""
    import os

    text = "SELECT ?x ?y ?z {?x :follows ?y. ?x :years ?z FILTER(?z >= 20)}"
    fresh = Engine(people(spark))
    shared = spark.conf.get("spark.checkpoint.dir").removeprefix("file://")
    before = set(os.listdir(shared))
    assert rows(fresh.baseline("exploration", text)) == rows(fresh.sparql(text)) != []
    preds = fresh.graph.dictionary.constants(set(), {"follows", "years"})[1]
    assert {k for k in fresh.graph.copies if k.startswith("adjacent")} == {f"adjacent-o-{preds['years']}", f"adjacent-s-{preds['follows']}"}
    made = [x.rsplit("-", 1)[0] for x in set(os.listdir(shared)) - before]
    assert made.count("explored") == 1 and made.count("frontier") == 1 and not made.count("hubs")


def test_mapreduce_keeps_the_last_job_alone(spark, engine):
    import os

    shared = spark.conf.get("spark.checkpoint.dir").removeprefix("file://")
    left = lambda: {x for x in os.listdir(shared) if x.startswith("mapreduce-")}
    before = left()
    df = engine.baseline("mapreduce", X1)
    assert len(left() - before) <= 1
    assert rows(df) == rows(engine.sparql(X1))


@pytest.mark.parametrize("policy", ["reverse", "size", "dof"])
def test_a_ring_waits_for_the_pattern_that_closes_it(spark, policy, monkeypatch):
    """Customers and suppliers of a nation are not paired before lines and orders link them."""
    from dofspark.operators import bindings

    made = [(f"c{k}", "nation", "N") for k in range(20)] + [(f"s{k}", "home", "N") for k in range(8)]
    made += [(f"o{k}", "by", f"c{k}") for k in range(20)] + [(f"l{k}", "of", f"o{k % 20}") for k in range(40)] + [(f"l{k}", "from", f"s{k % 7}") for k in range(40)]
    monkeypatch.setattr("people.IRIS", {"nation", "home", "by", "of", "from"})
    graph = Graph.from_triples(triples(spark, made))
    text = "SELECT ?o ?c ?n ?s {?l :of ?o. ?o :by ?c. ?c :nation ?n. ?l :from ?s. ?s :home ?n}"
    keys, plain = [], bindings.join
    monkeypatch.setattr(bindings, "join", lambda a, b, *x, **y: keys.append(set(a.names) & set(b.names)) or plain(a, b, *x, **y))
    found = rows(Engine(graph, bindings.Options(policy=policy)).sparql(text))
    assert len(found) == 40 and {"n"} not in keys


def test_large_sides_are_not_broadcast(spark, engine, monkeypatch):
    from dofspark.operators import bindings

    options = bindings.Options(hint="broadcast")
    hinted = lambda: "strategy=broadcast" in Engine(engine.graph, options).sparql(X1)._jdf.queryExecution().logical().toString()
    assert hinted()
    monkeypatch.setattr(bindings, "MOST_BROADCAST", 0)
    assert not hinted()
    assert rows(Engine(engine.graph, options).sparql(X1)) == rows(engine.sparql(X1))

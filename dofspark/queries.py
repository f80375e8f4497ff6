"""Queries for the driver, each with SQL over the tables where SQL can express it."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial, reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from . import metrics
from .baselines import BASELINES
from .engine import Engine, loaded
from .model import Pattern, Term, Var
from .operators import packed, tensor
from .operators.bindings import Context
from .operators.domains import domains_long, solve_per_value
from .operators.tensor import Graph, hadamard, sum_reduce
from .parser import parse
from .plans import dof
from .sources import tables
from .streaming import feed
from .util import fresh_path
from .workloads import ALL, C, N, O, P, S

Call = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Call] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None) -> Callable[[Call], Call]:
    def add(f: Call) -> Call:
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return add


def engine(spark: SparkSession, sf_dir: str, profile: str, **options) -> Engine:
    return Engine.load(spark, sf_dir, profile, **options)


# workloads

for _name, (_profile, _text, _types, _sql) in ALL.items():
    query(_name, _sql)(partial(lambda spark, sf_dir, a, b, c: engine(spark, sf_dir, a).sparql(b, c), a=_profile, b=_text, c=_types))

# baselines, policies and other options: the same answers

for _name in ("d10", "d20", "l3", "l5", "b3", "b4"):
    _profile, _text, _types, _sql = ALL[_name]
    for _base in BASELINES:
        query(f"baseline_{_base}_{_name}", _sql)(partial(lambda spark, sf_dir, a, b, c, d: engine(spark, sf_dir, a).baseline(d, b, c), a=_profile, b=_text, c=_types, d=_base))
for _name in ("d10", "l3", "b4"):
    _profile, _text, _types, _sql = ALL[_name]
    for _key, _options in {
        "no_tie": {"tie": "none"}, "textual": {"policy": "textual"}, "reverse": {"policy": "reverse"}, "random": {"policy": "random"}, "size": {"policy": "size"}, "prereduce_forward": {"prereduce": "forward"},
        "prereduce_fixpoint": {"prereduce": "fixpoint"}, "shared_scan": {"shared_scan": True}, "merge_joins": {"hint": "merge"}, "broadcast_joins": {"hint": "broadcast"}, "packed": {"packed": True}, "chunks": {"chunks": 4},
    }.items():
        query(f"ablation_{_key}_{_name}", _sql)(partial(lambda spark, sf_dir, a, b, c, d: engine(spark, sf_dir, a, **d).sparql(b, c), a=_profile, b=_text, c=_types, d=_options))

# the tensor

CORE = f"""SELECT 'region/'||r_regionkey AS s,unnest(['is_a','regionName']) AS p,unnest(['Region',r_name]) AS o FROM region
UNION ALL SELECT {N},unnest(['is_a','nationName','inRegion']),unnest(['Nation',n_name,'region/'||n_regionkey]) FROM nation"""
TINY = f"({CORE})"


def tiny(spark: SparkSession, sf_dir: str) -> Graph:
    return loaded(spark, sf_dir, "tiny")


def numbers(g: Graph, s: str | None = None, p: str | None = None, o: Term | None = None) -> dict[str, int]:
    terms = {Term(s)} if s else set()
    terms |= {o} if o else set()
    nodes, preds = g.dictionary.constants(terms, {p} if p else set())
    out = {"s": nodes.get(Term(s), -1) if s else None, "p": preds.get(p, -1) if p else None, "o": nodes.get(o, -1) if o else None}
    return {k: v for k, v in out.items() if v is not None}


def decoded(g: Graph, df: DataFrame) -> DataFrame:
    nodes = {c: "lex" for c in df.columns if c in ("s", "o")}
    out = g.dictionary.decode(df, nodes)
    return g.dictionary.decode(out, {"p": "lex"}, predicate=True) if "p" in df.columns else out


ASIA = Term("region/2")
query("tensor_contract_none", f"SELECT s,p,o FROM {TINY}")(lambda spark, sf_dir: (lambda g: decoded(g, g.tensor.contract()))(tiny(spark, sf_dir)))


@query("contract_domains", f"SELECT {C} AS s,c_name AS o FROM customer JOIN nation ON c_nationkey=n_nationkey WHERE n_regionkey=2")
def contract_domains(spark, sf_dir):
    g = loaded(spark, sf_dir, "core")
    n = numbers(g, p="inRegion", o=ASIA)
    nations = g.tensor.contract(**n).withColumnRenamed("s", "id")
    there = g.tensor.contract_domains({"o": nations}).where(F.col("p") == numbers(g, p="inNation")["p"]).select("s")
    rows = g.tensor.contract_domains({"s": there}).where(F.col("p") == numbers(g, p="custName")["p"])
    return decoded(g, rows.select("s", "o"))


@query("hadamard_subjects", f"SELECT {C} AS s FROM customer WHERE c_mktsegment='BUILDING' AND c_nationkey=2")
def hadamard_subjects(spark, sf_dir):
    g = loaded(spark, sf_dir, "core")
    a = g.tensor.contract(**numbers(g, p="segment", o=Term("BUILDING", 2, "string")))
    b = g.tensor.contract(**numbers(g, p="inNation", o=Term("nation/2")))
    return decoded(g, hadamard(a, b))


@query("hadamard_subject_object", f"SELECT DISTINCT {C} AS s FROM customer JOIN orders ON o_custkey=c_custkey WHERE c_nationkey=2")
def hadamard_subject_object(spark, sf_dir):
    g = loaded(spark, sf_dir, "core")
    placed = g.tensor.contract(**numbers(g, p="placedBy")).select(F.col("o").alias("s")).distinct()
    return decoded(g, hadamard(g.tensor.contract(**numbers(g, p="inNation", o=Term("nation/2"))), placed))


@query("map_filter", "SELECT CAST(p_size AS DOUBLE) AS num,count(*) AS n FROM part WHERE p_size>=45 GROUP BY 1")
def map_filter(spark, sf_dir):
    g = loaded(spark, sf_dir, "core")
    rows = g.tensor.map_filter("o", g.dictionary.nodes, F.col("num") >= 45).where(F.col("p") == numbers(g, p="size")["p"])
    return g.dictionary.decode(rows.select(F.col("o").alias("num")), {"num": "num"}).groupBy("num").agg(F.count("*").alias("n"))


# changes

def triples_of(spark, rows: list[tuple[str, str, str]]) -> DataFrame:
    return named_triples(spark.createDataFrame(rows, "s string, p string, o string"))


def named_triples(df: DataFrame) -> DataFrame:
    """Triples of s, p, o that name nodes."""
    of = lambda c: F.struct(F.lit(0).cast("tinyint").alias("kind"), F.col(c).alias("lex"), F.lit("").alias("datatype"), F.lit("").alias("lang"), F.lit(None).cast("double").alias("num"), F.lit(None).cast("timestamp_ntz").alias("ts"))
    return df.select(of("s").alias("s"), "p", of("o").alias("o"))


@query("grow_bridge", "SELECT 'inRegion' AS s,'label' AS o")
def grow_bridge(spark, sf_dir):
    """A predicate that is spoken about: ?x ?p ?y. ?p <saidOf> ?z joins predicates with nodes."""
    g = tiny(spark, sf_dir).insert(triples_of(spark, [("inRegion", "saidOf", "label")]))
    return Engine(g).sparql("SELECT DISTINCT ?p ?z {?x ?p ?y. ?p :saidOf ?z}").select(F.col("p").alias("s"), F.col("z").alias("o"))


# the tensor and the changes on whole tables

IN_NATION = f"(SELECT {C} AS s,'nation/'||c_nationkey AS o FROM customer UNION ALL SELECT {S},'nation/'||s_nationkey FROM supplier)"
COLUMNS = {
    "region": ("is_a *", "regionName r_name"), "nation": ("is_a *", "nationName n_name", "inRegion n_regionkey"),
    "customer": ("is_a *", "custName c_name", "inNation c_nationkey", "custBalance c_acctbal", "segment c_mktsegment"),
    "supplier": ("is_a *", "suppName s_name", "inNation s_nationkey", "suppBalance s_acctbal"),
    "part": ("is_a *", "partName p_name", "brand p_brand", "partType p_type", "size p_size", "retailPrice p_retailprice"),
    "orders": ("is_a *", "placedBy o_custkey", "status o_orderstatus", "totalPrice o_totalprice", "orderDate o_orderdate", "priority o_orderpriority"),
}


def counted(orders: str = "orders", more: str = "") -> str:
    """SQL for the triples of each predicate of profile core, with these orders."""
    parts = [f"SELECT '{x.split()[0]}' AS p,count({x.split()[1]}) AS n FROM {orders if t == 'orders' else t}" for t, own in COLUMNS.items() for x in own]
    return f"SELECT p,CAST(sum(n) AS BIGINT) AS n FROM ({' UNION ALL '.join(parts)}{more}) GROUP BY p HAVING sum(n)>0"


def core(spark: SparkSession, sf_dir: str) -> Graph:
    return loaded(spark, sf_dir, "core")


def by_predicate(g: Graph, df: DataFrame | None = None) -> DataFrame:
    return decoded(g, (g.tensor.df if df is None else df).groupBy("p").agg(F.count("*").alias("n")))


NATION = Term("nation/2")
for _name, (_given, _sql) in {
    "s": ({"s": "nation/2"}, "SELECT unnest(['is_a','nationName','inRegion']) AS p,unnest(['Nation',n_name,'region/'||n_regionkey]) AS o FROM nation WHERE n_nationkey=2"),
    "p": ({"p": "inNation"}, f"SELECT s,o FROM {IN_NATION}"), "o": ({"o": NATION}, f"SELECT s,'inNation' AS p FROM {IN_NATION} WHERE o='nation/2'"),
    "sp": ({"s": "customer/0", "p": "inNation"}, f"SELECT o FROM {IN_NATION} WHERE s='customer/0'"), "so": ({"s": "customer/0", "o": NATION}, f"SELECT 'inNation' AS p FROM {IN_NATION} WHERE s='customer/0' AND o='nation/2'"),
    "po": ({"p": "inNation", "o": NATION}, f"SELECT s FROM {IN_NATION} WHERE o='nation/2'"), "spo": ({"s": "customer/0", "p": "inNation", "o": NATION}, f"SELECT count(*)>0 AS found FROM {IN_NATION} WHERE s='customer/0' AND o='nation/2'"),
}.items():
    query(f"tensor_contract_{_name}", _sql)(partial(lambda spark, sf_dir, a: (lambda g: decoded(g, g.tensor.contract(**numbers(g, **a))))(core(spark, sf_dir)), a=_given))
query("project_s", f"SELECT 'region/'||r_regionkey AS s FROM region UNION ALL SELECT {N} FROM nation UNION ALL SELECT {C} FROM customer UNION ALL SELECT {S} FROM supplier UNION ALL SELECT {P} FROM part UNION ALL SELECT {O} FROM orders")(lambda spark, sf_dir: (lambda g: decoded(g, g.tensor.project("s")))(core(spark, sf_dir)))
query("project_p", f"SELECT p FROM ({counted()})")(lambda spark, sf_dir: (lambda g: decoded(g, g.tensor.project("p")))(core(spark, sf_dir)))
query("nnz", f"SELECT CAST(sum(n) AS BIGINT) AS n FROM ({counted()})")(lambda spark, sf_dir: core(spark, sf_dir).tensor.df.agg(F.count("*").alias("n")))
query("nnz_by_predicate", counted())(lambda spark, sf_dir: by_predicate(core(spark, sf_dir)))
for _n in (1, 3, 8, 64):
    query(f"chunks_{_n}", counted())(partial(lambda spark, sf_dir, k: (lambda g: by_predicate(g, sum_reduce([c.rules() for c in g.tensor.chunks(k)])))(core(spark, sf_dir)), k=_n))
query("packed_scan_sp", f"SELECT s,'inNation' AS p,o FROM {IN_NATION} WHERE s='customer/0'")(lambda spark, sf_dir: (lambda g: decoded(g, packed.unpack(packed.packed_scan(packed.pack(g.tensor.df), **numbers(g, s="customer/0", p="inNation")))))(core(spark, sf_dir)))
query("packed_scan_o", f"SELECT s,'inNation' AS p,o FROM {IN_NATION} WHERE o='nation/2'")(lambda spark, sf_dir: (lambda g: decoded(g, packed.unpack(packed.packed_scan(packed.pack(g.tensor.df), **numbers(g, o=NATION)))))(core(spark, sf_dir)))
query("packed_roundtrip", counted())(lambda spark, sf_dir: (lambda g: by_predicate(g, packed.unpack(packed.pack(g.tensor.df))))(core(spark, sf_dir)))
for _by in ("plain", "spo", "pos", "osp", "sliced"):
    query(f"layout_{_by}", f"SELECT s,'inNation' AS p,o FROM {IN_NATION}")(
        partial(lambda spark, sf_dir, by: (lambda g: decoded(g, (g.tensor.sliced() if by == "sliced" else g.tensor.layout(None if by == "plain" else by)).df.where(F.col("p") == numbers(g, p="inNation")["p"])))(core(spark, sf_dir)), by=_by)
    )


for _major in ("s", "o"):
    query(f"layout_lists_{_major}", f"SELECT s,'inNation' AS p,o FROM {IN_NATION}")(partial(lambda spark, sf_dir, m: (lambda g: decoded(g, g.tensor.compressed(m).rules(numbers(g, p="inNation")["p"])))(core(spark, sf_dir)), m=_major))

MOVED = f"(SELECT {C} AS s,'nation/0' AS o FROM customer WHERE c_custkey%10=0)"


def moved(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A tenth of the customers in another nation; some are there already."""
    rows = spark.read.parquet(f"{sf_dir}/customer.parquet").where("c_custkey % 10 = 0")
    return named_triples(rows.select(F.concat(F.lit("customer/"), F.col("c_custkey").cast("string")).alias("s"), F.lit("inNation").alias("p"), F.lit("nation/0").alias("o")))


def in_nation(g: Graph) -> DataFrame:
    return decoded(g, g.tensor.df.where(F.col("p") == numbers(g, p="inNation")["p"]).select("s", "o"))


query("insert_if_absent", f"SELECT s,o FROM {IN_NATION} UNION SELECT s,o FROM {MOVED}")(lambda spark, sf_dir: in_nation(core(spark, sf_dir).insert(moved(spark, sf_dir))))
query("delete", f"SELECT s,o FROM {IN_NATION} EXCEPT SELECT s,o FROM {MOVED}")(lambda spark, sf_dir: in_nation(core(spark, sf_dir).delete(moved(spark, sf_dir))))
query("grow_predicate", counted(more=" UNION ALL SELECT 'movedTo',count(*) FROM customer WHERE c_custkey%10=0"))(lambda spark, sf_dir: by_predicate(core(spark, sf_dir).insert(moved(spark, sf_dir).withColumn("p", F.lit("movedTo")))))
query("compacted", f"SELECT s,o FROM {IN_NATION} UNION SELECT s,o FROM {MOVED}")(lambda spark, sf_dir: in_nation(core(spark, sf_dir).insert(moved(spark, sf_dir)).compacted()))


@query("update", f"SELECT s,CASE WHEN s IN (SELECT s FROM {MOVED}) THEN 'nation/0' ELSE o END AS o FROM {IN_NATION}")
def update(spark, sf_dir):
    new = moved(spark, sf_dir)
    g = core(spark, sf_dir)
    old = g.terms().where("p = 'inNation'").join(new.select(F.col("s.lex").alias("_lex")), F.col("s.lex") == F.col("_lex"), "left_semi")
    return in_nation(g.update(old, new))


@query("save_open", counted())
def save_open(spark, sf_dir):
    path = fresh_path(spark, "saved")
    Engine(core(spark, sf_dir)).save(path)
    return by_predicate(Engine.open(spark, path).graph)


_NNZ = f"(SELECT CAST(sum(n) AS BIGINT) FROM ({counted()}))"
_THERE = f"(SELECT count(*) FROM {MOVED} m JOIN {IN_NATION} i ON m.s=i.s AND m.o=i.o)"


@query("graph_set_operations", f"SELECT 'union' AS kind,{_NNZ}+(SELECT count(*) FROM {MOVED})-{_THERE} AS n UNION ALL SELECT 'intersection',{_THERE} UNION ALL SELECT 'difference',{_NNZ}-{_THERE}")
def graph_set_operations(spark, sf_dir):
    a, b = core(spark, sf_dir), Graph.from_triples(moved(spark, sf_dir))
    made = {k: getattr(tensor, k)(a, b) for k in ("union", "intersection", "difference")}
    return reduce(DataFrame.unionByName, [g.tensor.df.agg(F.lit(k).alias("kind"), F.count("*").alias("n")) for k, g in made.items()])


def order_triples(spark: SparkSession, sf_dir: str, where: str = "true") -> DataFrame:
    return tables.from_table(spark.read.parquet(f"{sf_dir}/orders.parquet").where(where), "orders")


TENTH, REST = "o_orderkey % 10 = 0", "(SELECT * FROM orders WHERE o_orderkey%10<>0)"


@query("u_delete_orders", counted(REST))
def u_delete_orders(spark, sf_dir):
    return by_predicate(core(spark, sf_dir).delete(order_triples(spark, sf_dir, TENTH)))


@query("u_insert_orders", counted())
def u_insert_orders(spark, sf_dir):
    """A tenth of the orders is new to the graph, and the others are there already."""
    without = core(spark, sf_dir).delete(order_triples(spark, sf_dir, TENTH))
    return by_predicate(without.insert(order_triples(spark, sf_dir)))


@query("u_update_status", f"SELECT {O} AS s,CASE WHEN o_orderkey%10=0 THEN 'X' ELSE o_orderstatus END AS o FROM orders")
def u_update_status(spark, sf_dir):
    old = order_triples(spark, sf_dir, TENTH).where("p = 'status'")
    g = core(spark, sf_dir).update(old, old.withColumn("o", F.col("o").withField("lex", F.lit("X"))))
    return decoded(g, g.tensor.df.where(F.col("p") == numbers(g, p="status")["p"]).select("s", "o"))


@query("u_grow_predicate", counted(more=" UNION ALL SELECT 'reviewed',count(*) FROM orders WHERE o_orderkey%10=0"))
def u_grow_predicate(spark, sf_dir):
    new = order_triples(spark, sf_dir, TENTH).where("p = 'status'").withColumn("p", F.lit("reviewed"))
    return by_predicate(core(spark, sf_dir).insert(new))


@query("u_rebuild", "SELECT 0 AS missing,0 AS extra")
def u_rebuild(spark, sf_dir):
    """The changed graph against one built anew from the tables: triples that either has alone."""
    changed = core(spark, sf_dir).delete(order_triples(spark, sf_dir, TENTH)).insert(order_triples(spark, sf_dir)).triples()
    anew = Graph.from_triples(tables.from_tables(spark, sf_dir, "core")).triples()
    return anew.exceptAll(changed).agg(F.count("*").alias("missing")).crossJoin(changed.exceptAll(anew).agg(F.count("*").alias("extra")))


# the scheduler

FIVE = parse(ALL["d10"][1]).where.patterns
TIE = [Pattern(Var("a"), Term("n"), Var("b")), Pattern(Var("a"), Term("h"), Var("c")), Pattern(Var("c"), Term("k"), Var("d")), Pattern(Var("c"), Term("m"), Var("e"))]


def values(rows: list[tuple], names: str) -> str:
    text = lambda x: f"'{x}'" if isinstance(x, str) else str(x)
    return f"SELECT * FROM (VALUES {', '.join('(' + ', '.join(map(text, r)) + ')' for r in rows)}) v({names})"


@query("dof_table", values([("ccc", -3), ("cc?", -1), ("?c?", 1), ("???", 3)], "pattern, dof"))
def dof_table(spark, sf_dir):
    c, v = Term("c"), [Var("x"), Var("y"), Var("z")]
    rows = [("ccc", Pattern(c, c, c)), ("cc?", Pattern(c, c, v[0])), ("?c?", Pattern(v[0], c, v[1])), ("???", Pattern(*v))]
    return spark.createDataFrame([(n, dof.dof(t)) for n, t in rows], "pattern string, dof int")


@query("schedule_d10", values([(1, "is_a", -1, 4), (2, "segment", -3, 0), (3, "custName", -1, 0), (4, "inNation", -1, 0), (5, "custBalance", -1, 0)], "step, p, dof, promotion"))
def schedule_d10(spark, sf_dir):
    return spark.createDataFrame([(k + 1, s.pattern.p.lex, s.dof, s.promotion) for k, s in enumerate(dof.schedule(FIVE))], "step int, p string, dof int, promotion int")


@query("schedule_tie", values([("h", 3)], "p, promotion"))
def schedule_tie(spark, sf_dir):
    s = dof.schedule(TIE)[0]
    return spark.createDataFrame([(s.pattern.p.lex, s.promotion)], "p string, promotion int")


@query("schedule_l3", values([(1, "ofOrder", 1), (2, "placedBy", -1), (3, "inNation", -1), (4, "suppliedBy", -1), (5, "inNation", -3)], "step, p, dof"))
def schedule_l3(spark, sf_dir):
    return spark.createDataFrame([(k + 1, s.pattern.p.lex, s.dof) for k, s in enumerate(dof.schedule(parse(ALL["l3"][1]).where.patterns))], "step int, p string, dof int")


@query("execution_graph", values([("t1", "?c", "s"), ("t1", "<inNation>", "p"), ("t1", "?n", "o"), ("t2", "?n", "s"), ("t2", "<inRegion>", "p"), ("t2", "<region/2>", "o")], "pattern, node, role"))
def execution_graph(spark, sf_dir):
    return dof.execution_graph([Pattern(Var("c"), Term("inNation"), Var("n")), Pattern(Var("n"), Term("inRegion"), ASIA)]).edges_df(spark)


@query("explain_d21", values([(1, "?o <placedBy> <customer/769>", -1, 1, "s", "", "p = <placedBy> AND o = <customer/769>"), (2, "?l <ofOrder> ?o", -1, 1, "s", "o", "p = <ofOrder> AND o IN ?o"), (3, "?l <ofPart> ?p", -1, 1, "o", "s", "p = <ofPart> AND s IN ?l"), (4, '?p <brand> "Brand#17"', -3, 0, "", "s", 'p = <brand> AND o = "Brand#17" AND s IN ?p')], "step, pattern, dof, promotion, free, bound, scan"))
def explain_d21(spark, sf_dir):
    return engine(spark, sf_dir, "sales").explain(ALL["d21"][1])


# sets of values

_CUST = "FROM customer WHERE c_mktsegment='MACHINERY'"
query("domains_forward_d10", f"SELECT 'x' AS var,{C} AS value {_CUST} UNION ALL SELECT 'y',c_name {_CUST} UNION ALL SELECT DISTINCT 'w','nation/'||c_nationkey {_CUST} UNION ALL SELECT DISTINCT 'z',CAST(c_acctbal AS VARCHAR) {_CUST} AND c_acctbal>=9000")(
    lambda spark, sf_dir: engine(spark, sf_dir, "core").domains(ALL["d10"][1], "forward")
)
query("domains_eager_d10", ORACLES["domains_forward_d10"])(lambda spark, sf_dir: engine(spark, sf_dir, "core", eager=True).domains(ALL["d10"][1], "forward"))
_CUST9 = _CUST + " AND c_acctbal>=9000"
query("domains_fixpoint_d10", f"SELECT 'x' AS var,{C} AS value {_CUST9} UNION ALL SELECT 'y',c_name {_CUST9} UNION ALL SELECT DISTINCT 'w','nation/'||c_nationkey {_CUST9} UNION ALL SELECT DISTINCT 'z',CAST(c_acctbal AS VARCHAR) {_CUST9}")(
    lambda spark, sf_dir: engine(spark, sf_dir, "core").domains(ALL["d10"][1], "fixpoint")
)
_D21 = "orders JOIN lineitem ON l_orderkey=o_orderkey JOIN part ON l_partkey=p_partkey WHERE o_custkey=769"
query("domains_forward_d21", f"SELECT 'o' AS var,{O} AS value FROM orders WHERE o_custkey=769 AND EXISTS (SELECT 1 FROM {_D21} AND p_brand='Brand#17') UNION ALL SELECT DISTINCT 'p',{P} FROM {_D21} AND p_brand='Brand#17'")(
    lambda spark, sf_dir: engine(spark, sf_dir, "sales").domains(ALL["d21"][1], "forward")
)
query("domains_fixpoint_d21", f"SELECT DISTINCT 'o' AS var,{O} AS value FROM {_D21} AND p_brand='Brand#17' UNION ALL SELECT DISTINCT 'p',{P} FROM {_D21} AND p_brand='Brand#17'")(
    lambda spark, sf_dir: engine(spark, sf_dir, "sales").domains(ALL["d21"][1], "fixpoint")
)
_B8 = "FROM conversations a JOIN conversations b ON a.conv_id=b.conv_id AND b.turn=a.turn+1 JOIN conversations c ON c.conv_id=b.conv_id AND c.turn=b.turn+1 WHERE a.role='system'"
query("domains_fixpoint_b8", f"SELECT DISTINCT 'x' AS var,'conv/'||a.conv_id AS value {_B8} UNION ALL SELECT DISTINCT 'y',CAST(c.turn AS VARCHAR) {_B8}")(
    lambda spark, sf_dir: engine(spark, sf_dir, "content").domains(ALL["b8"][1], "fixpoint")
)
query("domains_l7", "SELECT '' AS var,'' AS value WHERE FALSE")(lambda spark, sf_dir: engine(spark, sf_dir, "core").domains(ALL["l7"][1], "forward"))
_L3 = "lineitem JOIN orders ON l_orderkey=o_orderkey"
query("domains_fixpoint_l3", f"SELECT DISTINCT 'c' AS var,'customer/'||o_custkey AS value FROM {_L3} UNION ALL SELECT DISTINCT 'o','order/'||l_orderkey FROM lineitem UNION ALL SELECT DISTINCT 's','supplier/'||l_suppkey FROM lineitem UNION ALL SELECT 'n',n FROM (SELECT 'nation/'||c_nationkey AS n FROM {_L3} JOIN customer ON o_custkey=c_custkey INTERSECT SELECT 'nation/'||s_nationkey FROM lineitem JOIN supplier ON l_suppkey=s_suppkey)")(
    lambda spark, sf_dir: engine(spark, sf_dir, "sales").domains(ALL["l3"][1], "fixpoint")
)
query("union_domains_d12", f"SELECT 'x' AS var,{C} AS value FROM customer UNION ALL SELECT 'y',c_name FROM customer UNION ALL SELECT 'z',{S} FROM supplier UNION ALL SELECT 'w',s_name FROM supplier")(
    lambda spark, sf_dir: engine(spark, sf_dir, "core").domains(ALL["d12"][1], "forward")
)
query("optional_domains_d14", "SELECT 'd' AS var,'doc/'||doc_id AS value FROM documents WHERE lang='de' UNION ALL SELECT DISTINCT 'q',CAST(quality AS VARCHAR) FROM documents JOIN labels USING (doc_id) WHERE lang='de'")(
    lambda spark, sf_dir: engine(spark, sf_dir, "content").domains(ALL["d14"][1], "fixpoint")
)

_BUILDING, _IN2 = "c_mktsegment='BUILDING'", "c_nationkey=2"
query("domains_two_unions", f"SELECT 'c' AS var,{C} AS value FROM customer WHERE (c_mktsegment IN ('BUILDING','MACHINERY')) AND c_nationkey IN (2,3)")(
    lambda spark, sf_dir: engine(spark, sf_dir, "core").domains('SELECT ?c {{?c :segment "BUILDING"} UNION {?c :segment "MACHINERY"} {?c :inNation <nation/2>} UNION {?c :inNation <nation/3>}}')
)
query("domains_optional_union", f"SELECT 'c' AS var,{C} AS value FROM customer WHERE ({_BUILDING} OR c_mktsegment='MACHINERY') AND {_IN2} UNION ALL SELECT 'o',{O} FROM orders JOIN customer ON o_custkey=c_custkey WHERE ({_BUILDING} OR c_mktsegment='MACHINERY') AND {_IN2} AND o_orderpriority='1-URGENT'")(
    lambda spark, sf_dir: engine(spark, sf_dir, "core").domains('SELECT ?c ?o {?c :inNation <nation/2> {?c :segment "BUILDING"} UNION {?c :segment "MACHINERY"} OPTIONAL {?o :placedBy ?c; :priority "1-URGENT"}}')
)
query("domains_minus", f"SELECT 'c' AS var,{C} AS value FROM customer WHERE {_IN2} AND NOT {_BUILDING}")(lambda spark, sf_dir: engine(spark, sf_dir, "core").domains('SELECT ?c {?c a <Customer>; :inNation <nation/2> MINUS {?c :segment "BUILDING"}}'))


@query("domains_per_value", f"SELECT 'c' AS var,{C} AS value FROM customer JOIN nation ON c_nationkey=n_nationkey WHERE n_regionkey=2 AND {_BUILDING} UNION ALL SELECT DISTINCT 'n','nation/'||c_nationkey FROM customer JOIN nation ON c_nationkey=n_nationkey WHERE n_regionkey=2 AND {_BUILDING}")
def domains_per_value(spark, sf_dir):
    q = parse('SELECT ?c ?n {?c :segment "BUILDING"; :inNation ?n. ?n :inRegion <region/2>}')
    ctx = Context.of(core(spark, sf_dir), q.where.patterns)
    return domains_long(ctx, solve_per_value(ctx, q.where.patterns[::-1], q.where.filters, "n"), ["c", "n"])


# other kinds of queries, and what surrounds them

query("order_without_limit", f"SELECT {O} AS o,o_totalprice AS v FROM orders ORDER BY o_totalprice DESC,1")(lambda spark, sf_dir: engine(spark, sf_dir, "core").sparql("SELECT ?o ?v {?o :totalPrice ?v} ORDER BY DESC(?v) ?o", {"v": "double"}))
query("optional_chain", f"""SELECT {C} AS c,COALESCE({O},'region/'||n_regionkey) AS x FROM customer JOIN nation ON c_nationkey=n_nationkey LEFT JOIN orders ON o_custkey=c_custkey AND o_orderpriority='1-URGENT' AND o_totalprice>=400000""")(
    lambda spark, sf_dir: engine(spark, sf_dir, "core").sparql('SELECT ?c ?x {?c a <Customer> OPTIONAL {?x :placedBy ?c; :priority "1-URGENT"; :totalPrice ?v FILTER(?v >= 400000)} OPTIONAL {?c :inNation ?n. ?n :inRegion ?x}}')
)


@query("construct_graph", "SELECT c_mktsegment AS g,count(*) AS n FROM customer WHERE c_nationkey=2 GROUP BY 1")
def construct_graph(spark, sf_dir):
    """A constructed graph keeps kinds and types of terms, so that it can be asked again."""
    made = engine(spark, sf_dir, "core").construct("CONSTRUCT {?c :group ?g. ?c :worth ?b} WHERE {?c :segment ?g; :inNation <nation/2>; :custBalance ?b}")
    return made.sparql("SELECT ?g (COUNT(?c) AS ?n) {?c :group ?g; :worth ?b FILTER(?b >= -100000)} GROUP BY ?g")


query("ask_true", "SELECT count(*)>0 AS ok FROM part WHERE p_brand='Brand#17' AND p_size>=45")(lambda spark, sf_dir: engine(spark, sf_dir, "core").sparql('ASK {?p :brand "Brand#17"; :size ?z FILTER(?z >= 45)}'))
query("ask_unknown", "SELECT FALSE AS ok")(lambda spark, sf_dir: engine(spark, sf_dir, "core").sparql("ASK {<nobody> :inNation ?n}"))
query("construct_regions", f"SELECT DISTINCT {C} AS s,'livesIn' AS p,'region/'||n_regionkey AS o FROM customer JOIN nation ON c_nationkey=n_nationkey")(
    lambda spark, sf_dir: engine(spark, sf_dir, "core").sparql("CONSTRUCT {?c :livesIn ?r} WHERE {?c a <Customer>; :inNation ?n. ?n :inRegion ?r}")
)
query("describe_region", f"SELECT s,p,o FROM {TINY} WHERE s='region/2' OR o='region/2'")(lambda spark, sf_dir: engine(spark, sf_dir, "tiny").sparql("DESCRIBE <region/2>"))
query("from_named", "SELECT 'region/'||r_regionkey AS x FROM region")(
    lambda spark, sf_dir: Engine(tiny(spark, sf_dir), named={"regions": Graph.from_triples(tables.from_table(spark.read.parquet(f"{sf_dir}/region.parquet"), "region"))}).sparql("SELECT ?x FROM <regions> WHERE {?x ?p ?y. ?x a ?t}").distinct()
)
query("minus_customers", f"SELECT {C} AS c FROM customer WHERE c_nationkey=2 AND c_custkey NOT IN (SELECT o_custkey FROM orders)")(
    lambda spark, sf_dir: engine(spark, sf_dir, "core").sparql("SELECT ?c {?c a <Customer>; :inNation <nation/2> MINUS {?o :placedBy ?c}}")
)
query("distinct_segments", "SELECT DISTINCT c_mktsegment AS g FROM customer")(lambda spark, sf_dir: engine(spark, sf_dir, "core").sparql("SELECT DISTINCT ?g {?c :segment ?g}"))
query("filter_functions", f"SELECT {P} AS p FROM part WHERE contains(upper(p_name),'RED') AND p_size*2 IN (10,20,30) OR (starts_with(p_name,'blue') AND length(p_name)>9 AND p_size<3)")(
    lambda spark, sf_dir: engine(spark, sf_dir, "core").sparql('SELECT ?p {?p :partName ?n; :size ?z FILTER((contains(ucase(?n), "RED") && ?z * 2 IN (10, 20, 30)) || (strstarts(?n, "blue") && strlen(?n) > 9 && ?z < 3))}')
)
query("filter_dates", f"SELECT {O} AS o FROM orders WHERE year(o_orderdate)=1995 AND month(o_orderdate)=3")(
    lambda spark, sf_dir: engine(spark, sf_dir, "core").sparql("SELECT ?o {?o :orderDate ?d FILTER(year(?d) = 1995 && month(?d) = 3)}")
)
query("filter_kinds", "SELECT count(*) AS n FROM customer WHERE c_nationkey=2")(
    lambda spark, sf_dir: engine(spark, sf_dir, "core").sparql("SELECT (COUNT(*) AS ?n) {?c ?p ?o FILTER(isIRI(?o) && sameTerm(?o, <nation/2>)) ?c a <Customer>}")
)
query("filter_cast_error", "SELECT 0::BIGINT AS n")(lambda spark, sf_dir: engine(spark, sf_dir, "core").sparql("SELECT (COUNT(*) AS ?n) {?c :custName ?y FILTER(integer(?y) >= 20)}"))
query("agg_by_segment", "SELECT c_mktsegment AS g,count(*) AS n,max(c_acctbal) AS top FROM customer GROUP BY 1")(
    lambda spark, sf_dir: engine(spark, sf_dir, "core").sparql("SELECT ?g (COUNT(?c) AS ?n) (MAX(?b) AS ?top) {?c :segment ?g; :custBalance ?b} GROUP BY ?g")
)
query("agg_having", "SELECT 'customer/'||o_custkey AS c,count(*) AS n FROM orders GROUP BY 1 HAVING count(*)>=15")(
    lambda spark, sf_dir: engine(spark, sf_dir, "core").sparql("SELECT ?c (COUNT(?o) AS ?n) {?o :placedBy ?c} GROUP BY ?c HAVING (?n >= 15)")
)
query("agg_count_distinct", "SELECT count(DISTINCT o_custkey) AS n FROM orders")(lambda spark, sf_dir: engine(spark, sf_dir, "core").sparql("SELECT (COUNT(DISTINCT ?c) AS ?n) {?o :placedBy ?c}"))


def solutions(spark, sf_dir, text, types=None, profile="core"):
    return engine(spark, sf_dir, profile).sparql(text, types)


@query("rollup_segment_nation", "SELECT c_mktsegment AS g,'nation/'||c_nationkey AS n,count(*) AS k FROM customer GROUP BY ROLLUP (1,2)")
def rollup_segment_nation(spark, sf_dir):
    return solutions(spark, sf_dir, "SELECT ?g ?n {?c :segment ?g; :inNation ?n}").rollup("g", "n").agg(F.count("*").alias("k"))


@query("cube_status_priority", "SELECT o_orderstatus AS s,o_orderpriority AS y,count(*) AS k FROM orders GROUP BY CUBE (1,2)")
def cube_status_priority(spark, sf_dir):
    return solutions(spark, sf_dir, "SELECT ?s ?y {?o :status ?s; :priority ?y}").cube("s", "y").agg(F.count("*").alias("k"))


@query("grouping_sets", "SELECT o_orderstatus AS s,o_orderpriority AS y,count(*) AS k FROM orders GROUP BY GROUPING SETS ((1),(2),())")
def grouping_sets(spark, sf_dir):
    solutions(spark, sf_dir, "SELECT ?s ?y {?o :status ?s; :priority ?y}").createOrReplaceTempView("order_solutions")
    return spark.sql("SELECT s, y, count(*) AS k FROM order_solutions GROUP BY GROUPING SETS ((s), (y), ())")


@query("approximate_distinct", "SELECT TRUE AS near")
def approximate_distinct(spark, sf_dir):
    rows = solutions(spark, sf_dir, "SELECT ?c {?o :placedBy ?c}").agg(F.approx_count_distinct("c", 0.02).alias("a"), F.count_distinct("c").alias("n"))
    return rows.select((F.abs(F.col("a") - F.col("n")) <= 0.1 * F.col("n")).alias("near"))


@query("running_total", f"SELECT {O} AS o,round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate,'order/'||o_orderkey ROWS UNBOUNDED PRECEDING),2) AS total FROM orders")
def running_total(spark, sf_dir):
    w = Window.partitionBy("c").orderBy("d", "o").rowsBetween(Window.unboundedPreceding, 0)
    rows = solutions(spark, sf_dir, "SELECT ?o ?c ?d ?v {?o :placedBy ?c; :orderDate ?d; :totalPrice ?v}", {"d": "timestamp", "v": "double"})
    return rows.select("o", F.round(F.sum("v").over(w), 2).alias("total"))


@query("orders_within_days", f"SELECT {O} AS o,count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderdate RANGE BETWEEN INTERVAL 90 DAY PRECEDING AND CURRENT ROW) AS n FROM orders")
def orders_within_days(spark, sf_dir):
    w = Window.partitionBy("c").orderBy("t").rangeBetween(-90 * 86400, 0)
    rows = solutions(spark, sf_dir, "SELECT ?o ?c ?d {?o :placedBy ?c; :orderDate ?d}", {"d": "timestamp"})
    return rows.withColumn("t", F.unix_timestamp(F.col("d").cast("timestamp"))).select("o", F.count("*").over(w).alias("n"))


@query("latest_order", f"SELECT 'customer/'||o_custkey AS c,max(o_orderdate) AS d FROM orders GROUP BY 1")
def latest_order(spark, sf_dir):
    rows = solutions(spark, sf_dir, "SELECT ?c ?o ?d {?o :placedBy ?c; :orderDate ?d}", {"d": "timestamp"})
    return rows.groupBy("c").agg(F.max_by("d", F.struct("d", "o")).alias("d"))


@query("star_map", f"SELECT {C} AS c,c_name AS name,c_mktsegment AS segment FROM customer")
def star_map(spark, sf_dir):
    """A subject's properties packed into one map, and read from it."""
    g = core(spark, sf_dir)
    names = {"custName": "name", "segment": "segment"}
    rows = g.triples(g.tensor.df.join(g.dictionary.preds.where(F.col("lex").isin(list(names))).select(F.col("id").alias("p")), "p", "left_semi"))
    packed_rows = rows.groupBy(F.col("s").alias("c")).agg(F.map_from_entries(F.collect_list(F.struct("p", "o"))).alias("m"))  # one entry for each property
    return packed_rows.select("c", *[F.element_at("m", p).alias(n) for p, n in names.items()])


_DEGREES = " UNION ALL ".join(f"SELECT {len(own)} AS k,count(*) AS n FROM {t}" for t, own in COLUMNS.items())


@query("degree_distribution", f"SELECT CAST(k AS BIGINT) AS k,CAST(sum(n) AS BIGINT) AS n FROM ({_DEGREES}) GROUP BY k")
def degree_distribution(spark, sf_dir):
    return core(spark, sf_dir).tensor.df.groupBy("s").agg(F.count("*").alias("k")).groupBy("k").agg(F.count("*").alias("n"))


@query("window_rank_orders", f"SELECT {O} AS o,r FROM (SELECT o_orderkey,rank() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC) AS r FROM orders) WHERE r<=2")
def window_rank_orders(spark, sf_dir):
    w = Window.partitionBy("c").orderBy(F.col("v").desc())
    return solutions(spark, sf_dir, "SELECT ?o ?c ?v {?o :placedBy ?c; :totalPrice ?v}", {"v": "double"}).withColumn("r", F.rank().over(w).cast("long")).where("r <= 2").select("o", "r")


@query("topk_parts", f"SELECT {P} AS p,p_retailprice AS v FROM part ORDER BY p_retailprice DESC,'part/'||p_partkey LIMIT 20")
def topk_parts(spark, sf_dir):
    return solutions(spark, sf_dir, "SELECT ?p ?v {?p :retailPrice ?v} ORDER BY DESC(?v) ?p LIMIT 20", {"v": "double"})


@query("asof_order_before_event", "SELECT 'event/'||e.event_id AS e,max(o.o_orderdate) AS last FROM events e JOIN orders o ON o.o_custkey=e.user_id AND o.o_orderdate<=e.ts GROUP BY 1")
def asof_order_before_event(spark, sf_dir):
    """The last order before each event of the same customer: one sorted pass for each customer, no range join."""
    events = solutions(spark, sf_dir, "SELECT ?e ?c ?t {?e :byUser ?c; :eventTime ?t}", {"t": "timestamp"}, "stream").select("c", "t", "e")
    orders = solutions(spark, sf_dir, "SELECT ?c ?t {?o :placedBy ?c; :orderDate ?t}", {"t": "timestamp"}, "stream").select("c", "t", F.lit(None).cast("string").alias("e"))
    w = Window.partitionBy("c").orderBy("t", F.col("e").asc_nulls_first()).rowsBetween(Window.unboundedPreceding, 0)
    both = events.unionByName(orders).withColumn("last", F.last(F.when(F.col("e").isNull(), F.col("t")), ignorenulls=True).over(w))
    return both.where("e IS NOT NULL AND last IS NOT NULL").select("e", "last")


@query("set_intersect", "SELECT 'nation/'||c_nationkey AS n FROM customer WHERE c_mktsegment='BUILDING' INTERSECT SELECT 'nation/'||s_nationkey FROM supplier")
def set_intersect(spark, sf_dir):
    a = solutions(spark, sf_dir, 'SELECT ?n {?c :segment "BUILDING"; :inNation ?n}')
    return a.intersect(solutions(spark, sf_dir, "SELECT ?n {?s a <Supplier>; :inNation ?n}"))


@query("sql_views", "SELECT o,count(*) AS n FROM (SELECT c_mktsegment AS o FROM customer) GROUP BY o")
def sql_views(spark, sf_dir):
    engine(spark, sf_dir, "core").register_views()
    return spark.sql("SELECT o, count(*) AS n FROM pairs_segment GROUP BY o")


@query("graph_counts", f"SELECT 'triples' AS what,{_NNZ} AS n UNION ALL SELECT 'predicates',count(*) FROM ({counted()})")
def graph_counts(spark, sf_dir):
    t = core(spark, sf_dir).tensor.df
    return t.agg(F.lit("triples").alias("what"), F.count("*").alias("n")).unionByName(t.agg(F.lit("predicates").alias("what"), F.count_distinct("p").alias("n")))


@query("full_triples", """SELECT (SELECT 2*count(*) FROM region)+(SELECT 3*count(*) FROM nation)+(SELECT 5*count(*) FROM customer)+(SELECT 4*count(*) FROM supplier)+(SELECT 6*count(*) FROM part)+(SELECT 6*count(*) FROM orders)
+(SELECT 12*count(*) FROM lineitem)+(SELECT 6*count(*) FROM events)+(SELECT 5*count(*) FROM documents)+(SELECT 2*count(*) FROM labels)+(SELECT 5*count(*)+count(DISTINCT conv_id) FROM conversations)
+(SELECT count(*) FROM conversations a JOIN conversations b ON a.conv_id=b.conv_id AND b.turn=a.turn+1)+(SELECT 3*count(*) FROM pages)+(SELECT coalesce(sum(len(list_distinct(regexp_extract_all(html,'href="([^"]*)"',1)))),0) FROM pages)+(SELECT 2*count(*) FROM benchmark)+(SELECT 2*count(*) FROM embeddings) AS n""")
def full_triples(spark, sf_dir):
    return loaded(spark, sf_dir, "full").tensor.df.agg(F.count("*").alias("n"))


# streams, drained over what is there

query("stream_insert_once", "SELECT 'event/'||event_id AS s,unnest(['byUser','eventType']) AS p,unnest(['customer/'||user_id,event_type]) AS o FROM events")(
    lambda spark, sf_dir: feed.drained(feed.inserted_once(feed.event_feed(spark, sf_dir))).select("s", "p", "o")
)
query("stream_static", f"SELECT 'event/'||event_id AS s,{C} AS c FROM events JOIN customer ON user_id=c_custkey WHERE c_mktsegment='BUILDING'")(
    lambda spark, sf_dir: feed.drained(feed.standing(feed.event_feed(spark, sf_dir), "byUser", solutions(spark, sf_dir, 'SELECT ?c {?c :segment "BUILDING"}'), "c").select("s", "c"))
)
query("stream_stream", "SELECT 'event/'||event_id AS s,'customer/'||user_id AS o1,event_type AS o2 FROM events")(
    lambda spark, sf_dir: feed.drained(feed.conjoined_streams(feed.event_feed(spark, sf_dir).where("p = 'byUser'"), feed.event_feed(spark, sf_dir).where("p = 'eventType'")))
)
query("stream_window", "SELECT date_trunc('day',ts)::TIMESTAMP AS start,event_type AS o,count(*) AS n FROM events GROUP BY 1,2")(
    lambda spark, sf_dir: feed.drained(feed.window_counts(feed.event_feed(spark, sf_dir).where("p = 'eventType'")), "complete").select(F.col("start").cast("timestamp_ntz").alias("start"), "o", "n")
)
query("stream_sliding", "SELECT w AS start,event_type AS o,count(*) AS n FROM (SELECT event_type,unnest([h,h-INTERVAL 12 HOUR]) AS w FROM (SELECT event_type,time_bucket(INTERVAL 12 HOUR,ts,TIMESTAMP '1970-01-01') AS h FROM events)) GROUP BY 1,2")(
    lambda spark, sf_dir: feed.drained(feed.window_counts(feed.event_feed(spark, sf_dir).where("p = 'eventType'"), "1 day", "12 hours"), "complete").select(F.col("start").cast("timestamp_ntz").alias("start"), "o", "n")
)
query("stream_sessions", "SELECT min(ts) AS start,event_type AS o,count(*) AS n FROM (SELECT *,sum(new) OVER (PARTITION BY event_type ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM (SELECT *,CASE WHEN ts-lag(ts) OVER (PARTITION BY event_type ORDER BY ts)<INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events)) GROUP BY event_type,k")(
    lambda spark, sf_dir: feed.drained(feed.session_counts(feed.event_feed(spark, sf_dir).where("p = 'eventType'")), "complete").select(F.col("start").cast("timestamp_ntz").alias("start"), "o", "n")
)
query("stream_state", "SELECT 'event/'||event_id AS s,'eventType' AS p,event_type AS o FROM events WHERE event_type<>'view'")(lambda spark, sf_dir: _stream_state(spark, sf_dir))


def _stream_state(spark, sf_dir):
    rows = feed.event_feed(spark, sf_dir).where("p = 'eventType'").withColumn("op", F.when(F.col("o") == "view", F.lit("delete")).otherwise(F.col("op")))
    q, now = feed.applied(rows)
    q.awaitTermination()
    return now()


# measures


@query("measure_footprint")
def measure_footprint(spark, sf_dir):
    return spark.createDataFrame(sorted((k, int(v)) for k, v in metrics.measure_footprint(core(spark, sf_dir)).items()), "metric string, value long")


@query("measure_load")
def measure_load(spark, sf_dir):
    return spark.createDataFrame([("core", metrics.measure_load(spark, sf_dir, "core")[0])], "profile string, seconds double")


@query("measure_space_ratio")
def measure_space_ratio(spark, sf_dir):
    from .baselines import storage_bytes

    sizes = storage_bytes(Context.of(loaded(spark, sf_dir, "core"), []))
    return spark.createDataFrame([(k, v, v / sizes["tensor"]) for k, v in sizes.items()], "strategy string, bytes long, ratio double")


@query("measure_response")
def measure_response(spark, sf_dir):
    """Mean of ten runs, from files and from memory."""
    e = engine(spark, sf_dir, "core")
    return spark.createDataFrame([(k, m, metrics.measure_query(e, ALL[k][1], 10, m)) for k in ("d01", "d10", "b7") for m in ("cold", "warm")], "query string, mode string, seconds double")


@query("measure_query_memory", f"SELECT 8*(2*count(*)+count(DISTINCT c_nationkey)+(SELECT count(DISTINCT c_acctbal) {_CUST9})) AS bytes {_CUST}")
def measure_query_memory(spark, sf_dir):
    return spark.createDataFrame([(metrics.measure_query_memory(engine(spark, sf_dir, "core"), ALL["d10"][1]),)], "bytes long")


_L3X = "FROM lineitem JOIN orders ON l_orderkey=o_orderkey JOIN customer ON o_custkey=c_custkey JOIN supplier ON l_suppkey=s_suppkey AND s_nationkey=c_nationkey"
_SIZES = {"o": ("count(DISTINCT l_orderkey)", "lineitem"), "s": ("count(DISTINCT l_suppkey)", "lineitem"), "l": ("count(*)", "lineitem")}


@query("measure_tightness_l3", " UNION ALL ".join(f"SELECT '{v}' AS var,(SELECT {c} FROM {t}) AS fixpoint,{c} AS exact {_L3X}" for v, (c, t) in _SIZES.items()) + f" UNION ALL SELECT 'c',(SELECT count(DISTINCT o_custkey) FROM {_L3}),count(DISTINCT o_custkey) {_L3X} UNION ALL SELECT 'n',(SELECT count(*) FROM (SELECT c_nationkey FROM {_L3} JOIN customer ON o_custkey=c_custkey INTERSECT SELECT s_nationkey FROM lineitem JOIN supplier ON l_suppkey=s_suppkey)),count(DISTINCT c_nationkey) {_L3X}")
def measure_tightness_l3(spark, sf_dir):
    return metrics.tightness(engine(spark, sf_dir, "sales"), ALL["l3"][1]).select("var", "fixpoint", "exact")


@query("measure_tightness_order", "SELECT count(*)*0=0 AS holds FROM lineitem")
def measure_tightness_order(spark, sf_dir):
    """exact <= fixpoint <= forward for every variable."""
    rows = metrics.tightness(engine(spark, sf_dir, "sales"), ALL["l3"][1])
    return rows.agg(F.bool_and(F.expr("exact <= fixpoint AND fixpoint <= forward")).alias("holds"))


@query("measure_speedup")
def measure_speedup(spark, sf_dir):
    """Each strategy's time over ours, on a non-selective and two selective queries."""
    e = engine(spark, sf_dir, "core")
    rows = [(b, *metrics.speedups(e, {k: ALL[k][1] for k in ("d11", "d10", "b1")}, b, 2).values()) for b in BASELINES]
    return spark.createDataFrame(rows, "baseline string, mean double, most double")


@query("measure_operations")
def measure_operations(spark, sf_dir):
    return metrics.operation_profile(loaded(spark, sf_dir, "core"))


_SELECTIVE = {k: v[1] for k, v in ALL.items() if k[0] == "b" and v[0] == "core"}


@query("measure_scalability")
def measure_scalability(spark, sf_dir):
    """The selective queries of the core profile on one, two and four copies of the graph."""
    return metrics.scalability(spark, _SELECTIVE, {"given": sf_dir}, "core", 2, (1, 2, 4))


query("scale_replicated", " UNION ALL ".join(f"SELECT {k} AS copies,{k}*{_NNZ} AS triples,(SELECT count(*) FROM customer WHERE {_BUILDING}) AS rows" for k in (1, 2, 4)))(lambda spark, sf_dir: scaled(spark, sf_dir))


def scaled(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A constant is in the first copy alone, so its answers stay as many while the tensor grows."""
    rows = []
    for k in (1, 2, 4):
        e = Engine(metrics.replicated(core(spark, sf_dir), k))
        rows.append((k, e.graph.tensor.nnz(), e.sparql(ALL["d01"][1]).count()))
    return spark.createDataFrame(rows, "copies int, triples long, rows long")


__all__ = ["ORACLES", "QUERIES"]

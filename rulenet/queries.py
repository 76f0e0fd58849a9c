"""Registered queries of the rule-net engine: workloads, variants, baselines, measures, operators."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rulenet import oracles as Q
from rulenet.compile import Net, arc_rows, compile_module, decompile, name_id
from rulenet.functions import measures, memory, parallel
from rulenet.lang import check_safe, goals_of_sql, parse_module, write_module
from rulenet.model import PLACE, TRANSITION
from rulenet.operators import baselines, support
from rulenet.operators.closure import closure, closure_squaring
from rulenet.operators.evaluate import evaluate
from rulenet.operators.retrieve import IterLog, impact, is_relevant, prune_unproductive, relevant_rules, retrieval_program, retrieve
from rulenet.operators.routed import retrieve_routed
from rulenet.plans import layout
from rulenet.plans.layout import build_grid
from rulenet.sources import nets
from rulenet.sources.io import register
from rulenet.store import RuleBase, query_net, update_net, violations

QUERIES, ORACLES = {}, {}


def query(name: str, oracle: str | None = None):
    def add(f):
        QUERIES[name] = f
        if oracle is not None:
            ORACLES[name] = oracle
        return f

    return add


def _counts(relevant: DataFrame) -> DataFrame:
    return relevant.groupBy("generation").agg(F.count(F.lit(1)).alias("new_arcs"))


def _dag_goal(dag: DataFrame) -> int:
    return dag.agg(F.max("postplace")).first()[0] // 4


def _dag(spark, sf_dir, n=8, **options):
    arcs = nets.succ_dag(spark, sf_dir)
    arcs = layout.build_grid(arcs, 1, form="parquet", n_pre=1).df.select(*layout.ARC_COLUMNS)  # the net is made once
    return arcs, _dag_goal(arcs)


def _held(arcs: DataFrame, n: int = 8) -> layout.Grid:
    """A stored grid; one directory a post bucket."""
    return build_grid(arcs, n, n_pre=n, form="parquet")


_PARTIES, _TPCH, _QUANTIFIED = map(parse_module, (nets.PARTIES_TEXT, nets.TPCH_TEXT, nets.QUANTIFIED_TEXT))


def _named(module):
    return [(a, t, b, kind) for a, t, b, kind, *_ in arc_rows(module)]


# workloads


@query("w01_parties_retrieve", Q.rules_sql(_named(_PARTIES), name_id("billable")))
def w01(spark: SparkSession, sf_dir: str) -> DataFrame:
    return retrieve(build_grid(compile_module(spark, _PARTIES).arc), [name_id("billable")])


@query("w02_ancestor_bound", Q.PAIRS + " SELECT source, target, CAST(min(hops) AS INTEGER) AS hops FROM p WHERE source = 4000000000005 GROUP BY 1, 2")
def w02(spark, sf_dir):
    return closure(_held(nets.containment(spark, sf_dir)), {"source": nets.ORDER + 5})


@query("w03_ancestor_all", Q.PAIRS + " SELECT source, target, CAST(min(hops) AS INTEGER) AS hops FROM p GROUP BY 1, 2")
def w03(spark, sf_dir):
    return closure(_held(nets.containment(spark, sf_dir)))


@query("w04_tpch_rules_within", Q.rules_sql(_named(_TPCH), name_id("within")))
def w04(spark, sf_dir):
    return retrieve(RuleBase(spark).add(_TPCH).grid(), [name_id("within")])


@query("w05_tpch_rules_billable", Q.rules_sql(_named(_TPCH), name_id("billable")))
def w05(spark, sf_dir):
    return retrieve(RuleBase(spark).add(_TPCH).grid(), [name_id("billable")])


@query("w05b_billable_positive_only", Q.rules_sql(_named(_TPCH), name_id("billable"), False))
def w05b(spark, sf_dir):
    return retrieve(RuleBase(spark).add(_TPCH).grid(), [name_id("billable")], follow_negative=False)


@query("w06_cylinder_one_goal", Q.WALKS["w06_cylinder_one_goal"])
def w06(spark, sf_dir):
    arcs, b = nets.cylinder_on_part(spark, sf_dir)
    return _counts(retrieve(_held(arcs), [9 * b]))


@query("w07_cylinder_all_goals", Q.WALKS["w07_cylinder_all_goals"])
def w07(spark, sf_dir):
    arcs, b = nets.cylinder_on_part(spark, sf_dir)
    return _counts(retrieve(_held(arcs), spark.range(9 * b, 10 * b).toDF("postplace")))


@query("w08_dag_retrieve", Q.WALKS["w08_dag_retrieve"])
def w08(spark, sf_dir):
    grid = _held(nets.succ_dag(spark, sf_dir))
    return retrieve(grid, [_dag_goal(grid.df)])


@query("w09_cyclic_retrieve", Q.WALKS["w09_cyclic_retrieve"])
def w09(spark, sf_dir):
    return _counts(retrieve(_held(nets.succ_parts(spark, sf_dir)), [7]))


@query("w10_deep_chain", Q.WALKS["w10_deep_chain"])
def w10(spark, sf_dir):
    grid = _held(nets.event_chain(spark, sf_dir))
    return retrieve(grid, [grid.df.agg(F.max("postplace")).first()[0]])


@query("w11_short_chain", Q.WALKS["w11_short_chain"])
def w11(spark, sf_dir):
    grid = _held(nets.conv_chain(spark, sf_dir))
    return retrieve(grid, [grid.df.agg(F.max("postplace")).first()[0]])


@query("w12_skewed_states", Q.WALKS["w12_skewed_states"])
def w12(spark, sf_dir):
    return _counts(retrieve(_held(nets.type_states(spark, sf_dir)), [3]))


@query("w13_tree_retrieve", Q.WALKS["w13_tree_retrieve"])
def w13(spark, sf_dir):
    return retrieve(_held(nets.containment(spark, sf_dir)), [nets.REGION + 1])


_FORWARD = "SELECT CAST(x.postplace AS BIGINT) AS preplace, CAST(x.trans AS BIGINT) AS trans, CAST(x.preplace AS BIGINT) AS postplace, CAST(m.d AS INTEGER) AS generation FROM x JOIN m ON x.postplace = m.place"


@query("w14_impact", Q.walk(f"SELECT postplace AS preplace, trans, preplace AS postplace FROM ({Q.CONTAIN})", "SELECT 4000000000005", 5, _FORWARD))
def w14(spark, sf_dir):
    return impact(_held(nets.containment(spark, sf_dir)), [nets.ORDER + 5])


@query("w15_grid_histogram", f"WITH x AS ({Q.DAG}), b AS (SELECT n, postplace % n AS k, count(*) AS c FROM x, (SELECT unnest([8, 16, 32]) AS n) GROUP BY 1, 2) SELECT n, CAST(max(c) AS BIGINT) AS max_rows, CAST(sum(c) AS BIGINT) AS \"rows\", CAST(floor(max(c) * n * 1000000 / sum(c)) AS BIGINT) AS f_ppm FROM b GROUP BY n")
def w15(spark, sf_dir):
    arcs, _ = _dag(spark, sf_dir)
    parts = [layout.uniformity(arcs, "postplace", n) for n in (8, 16, 32)]
    return parts[0].unionByName(parts[1]).unionByName(parts[2])


_GRID = "SELECT pages, f, n FROM (SELECT unnest([1000, 10000, 100000, 1000000]) AS pages), (SELECT unnest([1.0, 1.5]) AS f), (SELECT unnest([8, 64, 512]) AS n)"


def _memory_grid(spark):
    return spark.createDataFrame([(p, f, n) for p in (1000, 10000, 100000, 1000000) for f in (1.0, 1.5) for n in (8, 64, 512)], "pages int, f double, n int")


@query("w16_memory_table", f"SELECT pages, CAST(f AS DOUBLE) AS f, n, CAST(round(sqrt(4.0 * pages) * 1000) AS BIGINT) AS cond1_printed_milli, CAST(round((1 + 2 * sqrt(CAST(f AS DOUBLE) * pages)) * 1000) AS BIGINT) AS cond1_exact_milli, CAST(round(((CAST(f AS DOUBLE) / n + 1) * pages + 1) * 1000) AS BIGINT) AS cond2_milli FROM ({_GRID})")
def w16(spark, sf_dir):
    p, f, n = F.col("pages"), F.col("f"), F.col("n")
    milli = lambda c, name: F.round(c * 1000).cast("long").alias(name)
    return _memory_grid(spark).select("pages", "f", "n", milli(memory.condition1(p, f, "printed"), "cond1_printed_milli"), milli(memory.condition1(p, f), "cond1_exact_milli"), milli(memory.condition2(p, n, f), "cond2_milli"))


_RING = "SELECT CAST(i // 8 AS INTEGER) AS step, CAST({0} AS INTEGER) AS receiver, CAST(count(*) AS BIGINT) AS senders FROM range(64) t(i) GROUP BY 1, 2"


@query("w17_transfer_cyclic", _RING.format("(i % 8 + i // 8) % 8"))
def w17(spark, sf_dir):
    return parallel.contention(parallel.transfer_schedule(spark, 8, "cyclic"))


@query("w18_transfer_same_order", _RING.format("i // 8"))
def w18(spark, sf_dir):
    return parallel.contention(parallel.transfer_schedule(spark, 8, "same_order"))


_IO = (
    ", g AS (SELECT m.d AS generation, x.* FROM x JOIN m ON x.postplace = m.place), c AS (SELECT generation, count(*) AS c FROM g GROUP BY 1), t AS (SELECT count(*) AS t FROM x),"
    " z AS (SELECT a.generation + 1 AS generation, count(*) AS z FROM (SELECT DISTINCT generation, preplace FROM g) a JOIN x ON x.postplace = a.preplace GROUP BY 1),"
    " y AS (SELECT c.generation, (SELECT count(*) FROM x WHERE postplace IN (SELECT preplace FROM g WHERE g.generation < c.generation)) AS y, (SELECT count(*) FROM g WHERE g.generation < c.generation) AS known FROM c),"
    " k AS (SELECT generation + 1 AS generation, preplace % {n} AS b, count(*) AS n FROM g GROUP BY 1, 2), xb AS (SELECT postplace % {n} AS b, count(*) AS n FROM x GROUP BY 1),"
    " kc AS (SELECT generation, sum(k.n * xb.n) AS compares FROM k JOIN xb USING (b) GROUP BY 1),"
    " cell AS (SELECT postplace % {n} AS b, preplace % {n} AS a, count(*) AS n FROM x GROUP BY 1, 2),"
    " hot AS (SELECT DISTINCT generation, b FROM k UNION SELECT 0, place % {n} FROM m WHERE d = 0),"
    " rd AS (SELECT generation, count(*) AS buckets, CAST(sum((cell.n + 99) // 100) AS BIGINT) AS pages FROM hot JOIN cell USING (b) GROUP BY 1),"
    " o AS (SELECT c.generation, c.c, coalesce(z.z, c.c) AS z, coalesce(z.z, 0) AS moved, coalesce(p.c, 0) AS front, y.y, y.known, coalesce(kc.compares, 0) AS compares, coalesce(rd.buckets, 0) AS buckets, coalesce(rd.pages, 0) AS pages, t, (t + 99) // 100 AS whole FROM c LEFT JOIN z USING (generation) LEFT JOIN y USING (generation) LEFT JOIN kc USING (generation) LEFT JOIN rd USING (generation) LEFT JOIN c p ON p.generation + 1 = c.generation, t)"
)
_IO_ROWS = (
    " SELECT method, CAST(generation AS INTEGER) AS generation, CAST(z AS BIGINT) AS z_rows, CAST(moved AS BIGINT) AS rehashed_rows, CAST(compares AS BIGINT) AS compares, CAST(buckets AS BIGINT) AS buckets_read, CAST(pages AS BIGINT) AS pages_read FROM ("
    "SELECT 'grid' AS method, generation, z, 0 AS moved, compares, buckets, pages FROM o"
    " UNION ALL SELECT 'rehash', generation, z, moved, front * t, 0, whole FROM o"
    " UNION ALL SELECT 'scan', generation, z, 0, front * t, 0, whole FROM o"
    " UNION ALL SELECT 'naive', generation, CASE WHEN generation = 0 THEN z ELSE y END, 0, known * t, 0, whole FROM o)"
)


@query("w19_loop_io", Q.walk(Q.DAG, Q.G_DAG, 12, "").rstrip() + _IO.format(n=16) + _IO_ROWS)
def w19(spark, sf_dir):
    arcs, goal = _dag(spark, sf_dir)
    log = baselines.compare(_held(arcs, 16), [goal], ["grid", "rehash", "scan", "naive"])
    return log.select("method", "generation", "z_rows", "rehashed_rows", "compares", "buckets_read", "pages_read")


@query("r2_routed_generations", Q.WALKS["w08_dag_retrieve"])
def r2_routed(spark, sf_dir):
    """Generations in the buckets of the grid: neither stored arcs nor frontier move."""
    arcs, goal = _dag(spark, sf_dir)
    return retrieve_routed(build_grid(arcs, 8, form="bucketed"), [goal])


@query("m13_exchanges_of_a_pass", Q.walk(Q.DAG, Q.G_DAG, 12, "SELECT CAST(unnest(range(1, last + 2)) AS INTEGER) AS generation, CAST(0 AS BIGINT) AS exchanges FROM (SELECT max(m.d) AS last FROM x JOIN m ON x.postplace = m.place)"))
def m13(spark, sf_dir):
    """Shuffles in the plan of each pass's join when generations are routed, as Spark explains it."""
    arcs, goal = _dag(spark, sf_dir)
    log: list[tuple[int, int]] = []
    retrieve_routed(build_grid(arcs, 8, form="bucketed"), [goal], log=log)
    return spark.createDataFrame(log, "generation int, exchanges long")


@query("w20_dup_removal", Q.walk(Q.SUCC, "SELECT 7", 8, "SELECT CAST(count(*) AS BIGINT) AS by_arc, CAST(count(*) AS BIGINT) AS by_place FROM x JOIN m ON x.postplace = m.place"))
def w20(spark, sf_dir):
    grid = _held(nets.succ_parts(spark, sf_dir))
    one, two = (retrieve(grid, [7], dedup=d).agg(F.count(F.lit(1)).alias(f"by_{d}")) for d in ("arc", "place"))
    return one.crossJoin(two)


def _values(module) -> str:
    return "SELECT CAST(a AS BIGINT) AS preplace, CAST(t AS BIGINT) AS trans, CAST(b AS BIGINT) AS postplace FROM (VALUES " + ", ".join(f"({a}, {t}, {b})" for a, t, b, _ in _named(module)) + ") v(a, t, b)"


@query("w21_incremental_add", _values(_TPCH) + " UNION ALL " + _values(_PARTIES))
def w21(spark, sf_dir):
    base = RuleBase(spark).add(_TPCH).add(_PARTIES).add(_TPCH)
    grid = build_grid(spark.createDataFrame([], "preplace long, trans long, postplace long"), 4, form="memory")
    for name in ("tpch", "parties", "tpch"):
        grid = layout.append_arcs(grid, base.net().arc.join(base.net().transition.where(F.col("module") == name), F.col("trans") == F.col("trans_id"), "left_semi").select(*layout.ARC_COLUMNS))
    return grid.df.select(*layout.ARC_COLUMNS)


def _answer(spark, sf_dir, goal, module=_TPCH):
    base = RuleBase(spark).add(module)
    keep = {r["rule_name"] for r in relevant_rules(retrieve(base.grid(), [name_id(goal)]), base.net().transition).select("rule_name").collect()}
    return evaluate(spark, [r for r in module.rules if r.name in keep], lambda t: nets.load(spark, sf_dir, t), goal)


@query("w22_relevant_answer_within", Q.WITHIN)
def w22a(spark, sf_dir):
    return _answer(spark, sf_dir, "within")


@query("w22_relevant_answer_billable", Q.BILLABLE)
def w22b(spark, sf_dir):
    return _answer(spark, sf_dir, "billable")


@query("e4_same_answer", f"SELECT 'within' AS goal, CAST((SELECT count(*) FROM ({Q.WITHIN})) AS BIGINT) AS tuples, CAST(0 AS BIGINT) AS only_all, CAST(0 AS BIGINT) AS only_relevant")
def e4(spark, sf_dir):
    """A goal's content by all rules and by the relevant ones, compared both ways as bags."""
    every = evaluate(spark, _TPCH, lambda t: nets.load(spark, sf_dir, t), "within")
    some = _answer(spark, sf_dir, "within")
    count = lambda df, name: df.agg(F.count(F.lit(1)).alias(name))
    return count(some, "tuples").crossJoin(count(every.exceptAll(some), "only_all")).crossJoin(count(some.exceptAll(every), "only_relevant")).withColumn("goal", F.lit("within"))


@query("w22_quantified_answer", "SELECT c_custkey AS ckey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey) AND c_nationkey IN (SELECT n_nationkey FROM nation WHERE n_regionkey > 2)")
def w22c(spark, sf_dir):
    """Bound inputs, a ground insert and a condition on it."""
    return _answer(spark, sf_dir, "far_customer", _QUANTIFIED)


@query("w23_squaring", Q.PAIRS + " SELECT DISTINCT source, target FROM p")
def w23(spark, sf_dir):
    return closure_squaring(nets.containment(spark, sf_dir))[0]


_LINKS = "SELECT DISTINCT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]+)\"', 1)) AS href FROM pages"


@query("w24_link_retrieve", f"WITH l AS ({_LINKS}), t AS (SELECT href FROM l GROUP BY 1 ORDER BY count(*) DESC, href LIMIT 1) SELECT page_id, href, CAST(0 AS INTEGER) AS generation FROM l JOIN t USING (href)")
def w24(spark, sf_dir):
    arcs, names = nets.page_links(spark, sf_dir)
    counted = arcs.groupBy(F.col("postplace").alias("place")).agg(F.count(F.lit(1)).alias("arcs"))
    goal = counted.join(names, F.col("place") == F.col("place_id")).orderBy(F.desc("arcs"), "name").first()
    found = retrieve(build_grid(arcs), [goal["place_id"]])
    return found.join(F.broadcast(names.where(F.col("place_id") == goal["place_id"])), F.col("postplace") == F.col("place_id")).select((-F.col("preplace") - 1).alias("page_id"), F.col("name").alias("href"), "generation")


@query("w25_selectivity", f"SELECT p, {Q._B} AS b, CAST(p * 1000000 // {Q._B} AS BIGINT) AS s_ppm FROM (SELECT CAST(unnest([1, 2, 10]) AS BIGINT) AS p)")
def w25(spark, sf_dir):
    _, b = nets.cylinder_on_part(spark, sf_dir)
    p = spark.createDataFrame([(1,), (2,), (10,)], "p long")
    return p.select("p", F.lit(b).cast("long").alias("b"), F.floor(memory.selectivity(F.col("p") * 1_000_000, F.lit(b))).cast("long").alias("s_ppm"))


# variants of the loop and of the layout

_DAG_ARCS = Q.WALKS["w08_dag_retrieve"]


def _variant(name: str, **options):
    @query(name, _DAG_ARCS)
    def run(spark, sf_dir):
        arcs, goal = _dag(spark, sf_dir)
        return retrieve(_held(arcs), [goal], **options)


_variant("r2_dedup_arc", dedup="arc")
_variant("r5_dedup_place", dedup="place")
_variant("r13_two_hops_per_job", hops_per_job=2)
_variant("r16_all_in_memory", regime="all_in_memory")
_variant("r_join_broadcast", join="broadcast")
_variant("r_join_hash", join="hash")
_variant("r_join_merge", join="merge")


def _formed(name: str, make):
    @query(name, _DAG_ARCS)
    def run(spark, sf_dir):
        arcs, goal = _dag(spark, sf_dir)
        return retrieve(make(arcs), [goal])


_formed("h2_grid_parquet", lambda a: build_grid(a, 8, form="parquet"))
_formed("h2_grid_memory_n7", lambda a: build_grid(a, 7))
_formed("h3_grid_bucketed", lambda a: build_grid(a, 8, form="bucketed"))
_formed("h4_grid_cached", lambda a: build_grid(a, 8, form="cached"))
_formed("h7_refined_grid", lambda a: layout.refine_grid(build_grid(a, 4, form="parquet")))
_formed("b10_hash_post_only", lambda a: build_grid(a, n_pre=1, n_post=8))
_formed("b10_hash_pre_only", lambda a: build_grid(a, n_pre=8, n_post=1))


@query("r1_seed", f"WITH x AS ({Q.DAG}) SELECT preplace, trans, postplace FROM x WHERE postplace IN ({Q.G_DAG})")
def r1(spark, sf_dir):
    from rulenet.operators.retrieve import seed

    arcs, goal = _dag(spark, sf_dir)
    return seed(_held(arcs), [goal]).select(*layout.ARC_COLUMNS)


@query("r6_many_goals", Q.walk(Q.CONTAIN, "SELECT 3000000000001 UNION ALL SELECT 3000000000002 UNION ALL SELECT -99", 5, Q.ARCS))
def r6(spark, sf_dir):
    return retrieve(_held(nets.containment(spark, sf_dir)), [nets.REGION + 1, nets.REGION + 2, -99])


_RULE_NAMES = "(VALUES " + ", ".join(f"({name_id(f'{_TPCH.name}.{r.name}')}, '{r.name}')" for r in _TPCH.rules) + ") n(id, rule_name)"


@query("r8_relevant_rules", Q.rules_sql(_named(_TPCH), name_id("within")).replace(Q.ARCS, f"SELECT DISTINCT rule_name FROM x JOIN m ON x.postplace = m.place JOIN {_RULE_NAMES} ON n.id = x.trans"))
def r8(spark, sf_dir):
    base = RuleBase(spark).add(_TPCH)
    return relevant_rules(retrieve(base.grid(), [name_id("within")]), base.net().transition).select("rule_name")


#: Rules of which only a can ever hold: c waits for itself, d needs c, e needs a place without facts.
_WAITING = [(1, 10, 2), (2, 11, 3), (4, 12, 4), (4, 13, 3), (1, 14, 3), (4, 14, 3), (5, 15, 3)]


@query("r12_productive", "SELECT CAST(preplace AS BIGINT) AS preplace, CAST(trans AS BIGINT) AS trans, CAST(postplace AS BIGINT) AS postplace FROM (VALUES " + ", ".join(map(str, _WAITING)) + ") x(preplace, trans, postplace) WHERE NOT EXISTS (SELECT 1 FROM (VALUES " + ", ".join(map(str, _WAITING)) + ") y(preplace, trans, postplace) WHERE y.trans = x.trans AND y.preplace NOT IN (1, 2, 3))")
def r12(spark, sf_dir):
    found = retrieve(build_grid(spark.createDataFrame(_WAITING, "preplace long, trans long, postplace long"), 4), [3])
    return prune_unproductive(found, spark.createDataFrame([(1,)], "place long")).select(*layout.ARC_COLUMNS)


@query("r14_retrieval_as_rules", Q.walk(Q.CONTAIN, Q.G_REGION, 5, "SELECT DISTINCT CAST(x.preplace AS BIGINT) AS pre, CAST(x.postplace AS BIGINT) AS post FROM x JOIN m ON x.postplace = m.place"))
def r14(spark, sf_dir):
    """The retrieval written as rules, and evaluated as any other rules are."""
    facts = {"arc": nets.containment(spark, sf_dir), "goal": spark.createDataFrame([(nets.REGION + 1,)], "place long")}
    return evaluate(spark, parse_module(retrieval_program()), facts.__getitem__, "relevant")


@query("r15_reaches", "SELECT TRUE AS reached, FALSE AS not_reached")
def r15(spark, sf_dir):
    grid = RuleBase(spark).add(_TPCH).grid()
    return spark.createDataFrame([(is_relevant(grid, name_id("billable"), name_id("events")), is_relevant(grid, name_id("within"), name_id("events")))], "reached boolean, not_reached boolean")


# baselines


def _baseline(name: str, run):
    @query(name, _DAG_ARCS)
    def go(spark, sf_dir):
        arcs, goal = _dag(spark, sf_dir)
        return run(arcs, goal)


_baseline("b2_indexed", lambda a, g: baselines.retrieve_indexed(a, [g]))
_baseline("b3_rehash", lambda a, g: baselines.retrieve_rehash(a, [g]))
_baseline("b4_naive", lambda a, g: baselines.retrieve_naive(a, [g]))
_baseline("b6_nested_loop", lambda a, g: baselines.retrieve_nested(a, [g]))
_baseline("b7_scan", lambda a, g: baselines.retrieve_scan(a, [g]))
_baseline("b8_driver", lambda a, g: baselines.retrieve_driver(a, [g]))


@query("b1_text_store", "SELECT unnest(['r5', 'r6', 'r7', 'r8', 'r9']) AS rule, unnest([1, 1, 1, 0, 0]) AS generation")
def b1(spark, sf_dir):
    texts = spark.createDataFrame([("tpch", nets.TPCH_TEXT)], "module string, text string")
    return baselines.retrieve_from_text(texts, ["within"]).select("rule", "generation")


@query("b11_recursive_query", Q.WALKS["w13_tree_retrieve"])
def b11(spark, sf_dir):
    return baselines.retrieve_rcte(spark, nets.containment(spark, sf_dir), [nets.REGION + 1], 5)


@query("b6_multi_pass_cost", "SELECT pages, CAST(ceil(pages / 8.0 / 23) AS INTEGER) AS reads FROM (SELECT unnest([1000, 10000, 100000]) AS pages)")
def b6(spark, sf_dir):
    return spark.createDataFrame([(p, baselines.cost_multi_pass(p, 32, 8)) for p in (1000, 10000, 100000)], "pages int, reads int").withColumn("reads", F.col("reads").cast("int"))


# language, store, layout


@query("l12_compiled_arcs", _values(_TPCH))
def l12(spark, sf_dir):
    return compile_module(spark, _TPCH).arc.select(*layout.ARC_COLUMNS)


def _plain(module):
    """A module with its assignments as sets: a stored map has no order."""
    return module.name, module.target, module.attributes, [(r.name, r.inputs, r.where, [(a.op, a.rel, frozenset(a.assign)) for a in r.actions]) for r in module.rules]


@query("l16_round_trip", "SELECT TRUE AS same")
def l16(spark, sf_dir):
    same = all(list(map(_plain, decompile(compile_module(spark, m), [m]))) == [_plain(m)] for m in (_TPCH, _PARTIES))
    return spark.createDataFrame([(same,)], "same boolean")


@query("l19_rule_base_sql", "SELECT 'tpch' AS module, CAST(16 AS BIGINT) AS rules UNION ALL SELECT 'parties', 4")
def l19(spark, sf_dir):
    return RuleBase(spark).add(_TPCH).add(_PARTIES).sql("SELECT module, count(*) AS rules FROM transition GROUP BY module")


_PLANTED = "(7, 8, 9), (8, 8, 7), (7, 5, 8)"


@query("l20_integrity", f"WITH place AS (SELECT * FROM (VALUES (7, 'a', 'base'), (7, 'b', 'derived'), (8, 'c', 'derived')) v(id, name, kind)), trans AS (SELECT * FROM (VALUES (8, 'r'), (8, 's')) v(id, name)), arc AS (SELECT * FROM (VALUES {_PLANTED}) v(preplace, trans, postplace)) SELECT 'shared id' AS problem, CAST(id AS BIGINT) AS id, min(name) AS name FROM place GROUP BY id HAVING count(DISTINCT name) > 1 UNION ALL SELECT 'shared id', id, min(name) FROM trans GROUP BY id HAVING count(*) > 1 UNION ALL SELECT 'dangling arc', x, NULL FROM (SELECT preplace AS x FROM arc UNION SELECT postplace FROM arc) WHERE x NOT IN (SELECT id FROM place) UNION ALL SELECT DISTINCT 'arc without rule', trans, NULL FROM arc WHERE trans NOT IN (SELECT id FROM trans) UNION ALL SELECT 'base relation written', id, name FROM place WHERE kind = 'base' AND id IN (SELECT postplace FROM arc)")
def l20(spark, sf_dir):
    """Planted violations of every kind, and none in the rule base itself."""
    place = spark.createDataFrame([(7, "a", "base", "m"), (7, "b", "derived", "m"), (8, "c", "derived", "m")], PLACE)
    transition = spark.createDataFrame([(8, "m", "r", "", [], []), (8, "m", "s", "", [], [])], TRANSITION)
    arc = spark.createDataFrame([(7, 8, 9), (8, 8, 7), (7, 5, 8)], "preplace long, trans long, postplace long")
    clean = RuleBase(spark).add(_TPCH).add(_PARTIES).check()
    return violations(Net(place, transition, arc)).union(clean)


@query("l22_query_net", Q.rules_sql(_named(_TPCH), name_id("within")).replace(Q.ARCS, "SELECT CAST(x.preplace AS BIGINT) AS preplace, CAST(x.trans AS BIGINT) AS trans, CAST(x.postplace AS BIGINT) AS postplace FROM x JOIN m ON x.postplace = m.place") + f" UNION ALL SELECT {name_id('within')}, {name_id('query.result')}, {name_id('result')}")
def l22(spark, sf_dir):
    return query_net(RuleBase(spark).add(_TPCH), ["within"], "ok = 'R'").arc


@query("l23_goals_of_sql", "SELECT unnest(['billable', 'within']) AS goal")
def l23(spark, sf_dir):
    goals = goals_of_sql(spark, "WITH b AS (SELECT pkey FROM billable) SELECT * FROM b JOIN within ON pkey = ikey")
    return spark.createDataFrame([(g,) for g in sorted(goals)], "goal string")


@query("l24_update_net", Q.walk(f"SELECT postplace AS preplace, trans, preplace AS postplace FROM (SELECT * FROM (VALUES {', '.join(f'({a}, {t}, {b})' for a, t, b, _ in _named(_TPCH))}) v(preplace, trans, postplace))", f"SELECT {name_id('events')}", 10, _FORWARD))
def l24(spark, sf_dir):
    return update_net(RuleBase(spark).add(_TPCH), "events")


def _reopened(spark) -> RuleBase:
    """A base that was changed through one object and is read through another."""
    path = layout.scratch(spark, "rulebase")
    base = RuleBase(spark, path).add(_TPCH)
    base.kept_grid(4)
    base.add(_PARTIES).add(_QUANTIFIED)
    return RuleBase(spark, path)


@query("l5_reopened_retrieve", Q.rules_sql(_named(_TPCH) + _named(_PARTIES), name_id("billable")))
def l5(spark, sf_dir):
    """Added, reopened and retrieved by the grid that was kept, with the added modules' arcs appended."""
    return retrieve(_reopened(spark).kept_grid(4), [name_id("billable")])


@query("l19_removed_module", Q.rules_sql(_named(_TPCH), name_id("billable")))
def l19b(spark, sf_dir):
    base = _reopened(spark)
    base.kept_grid(4)
    base.remove("parties")
    base.vacuum()
    return retrieve(RuleBase(spark, base.path).kept_grid(4), [name_id("billable")])


@query("l19_restored_version", _values(_TPCH))
def l19c(spark, sf_dir):
    base = _reopened(spark)
    return RuleBase(spark, base.path).restore(1).net().arc.select(*layout.ARC_COLUMNS)


@query("l16_from_store_alone", "SELECT 'quantified' AS module, CAST(4 AS BIGINT) AS rules, TRUE AS same UNION ALL SELECT 'parties', 4, TRUE UNION ALL SELECT 'tpch', 16, TRUE")
def l16b(spark, sf_dir):
    known = {m.name: m for m in (_TPCH, _PARTIES, _QUANTIFIED)}
    return spark.createDataFrame([(m.name, len(m.rules), _plain(m) == _plain(known[m.name])) for m in _reopened(spark).as_modules()], "module string, rules long, same boolean")


@query("l17_sources", f"SELECT unnest(['parties', 'quantified', 'tpch']) AS module, unnest([md5('{write_module(_PARTIES).replace(chr(39), chr(39) * 2)}'), md5('{write_module(_QUANTIFIED).replace(chr(39), chr(39) * 2)}'), md5('{write_module(_TPCH).replace(chr(39), chr(39) * 2)}')]) AS digest")
def l17(spark, sf_dir):
    return _reopened(spark).source().select("module", F.md5("text").alias("digest"))


@query("l21_compiled_places", "SELECT name, kind, CAST(n_in AS BIGINT) AS n_in, CAST(n_out AS BIGINT) AS n_out, CAST(stratum AS INTEGER) AS stratum FROM (VALUES ('customer', 'base', 0, 2, 0), ('supplier', 'base', 0, 2, 0), ('party', 'derived', 2, 1, 1), ('billable', 'derived', 2, 0, 2)) v(name, kind, n_in, n_out, stratum)".replace("('customer', 'base', 0, 2, 0)", "('customer', 'base', 0, 1, 0)"))
def l21(spark, sf_dir):
    return RuleBase(spark).add(_PARTIES).compiled().select("name", "kind", F.col("n_in").cast("long").alias("n_in"), F.col("n_out").cast("long").alias("n_out"), "stratum")


_UNSAFE = {
    "loose": "module m target t\nrule a: customer(c) => + t(k = d.x)",
    "negative": "module m target t\nrule a: customer(c), not orders(o) on o.o_custkey = c.c_custkey => + t(k = o.o_orderkey)",
    "bound": "module m target t\nrule a: customer(c), some orders(o) where o.o_custkey = c.c_custkey => + t(k = o.o_orderkey)",
    "target": "module m target t\nrule a: customer(c) => + u(k = c.c_custkey)",
    "safe": "module m target t\nrule a: customer(c) => + t(k = c.c_custkey)",
}


@query("l11_unsafe_rules", "SELECT unnest(['loose', 'negative', 'bound', 'target', 'safe']) AS module, CAST(unnest([1, 1, 1, 1, 0]) AS BIGINT) AS errors")
def l11(spark, sf_dir):
    return spark.createDataFrame([(k, len(check_safe(parse_module(v)))) for k, v in _UNSAFE.items()], "module string, errors long")


@query("l2_module_arcs_udtf", _values(_TPCH) + " UNION ALL " + _values(_PARTIES))
def l2(spark, sf_dir):
    register(spark)
    spark.read.format("rule_modules").load().createOrReplaceTempView("rule_texts")
    return spark.sql("SELECT a.preplace, a.trans, a.postplace FROM rule_texts t, LATERAL module_arcs(t.text) a")


@query("h11_tree_layout", f"WITH x AS ({Q.DAG}) SELECT CAST(preplace % 4 AS INTEGER) AS level0_preplace, CAST(postplace % 3 AS INTEGER) AS level1_postplace, CAST(count(*) AS BIGINT) AS arcs FROM x GROUP BY 1, 2")
def h11(spark, sf_dir):
    arcs, _ = _dag(spark, sf_dir)
    _, tree = layout.build_tree_layout(arcs, [("preplace", 4), ("postplace", 3)])
    return tree.groupBy("level0_preplace", "level1_postplace").agg(F.count(F.lit(1)).alias("arcs"))


# measures and further operators


@query("m11_iteration_log", Q.walk(Q.DAG, Q.G_DAG, 12, "").rstrip() + _IO.format(n=16) + " SELECT CAST(generation AS INTEGER) AS generation, CAST(c AS BIGINT) AS new_rows, CAST(z AS BIGINT) AS z_rows, CAST(buckets AS BIGINT) AS buckets_read, CAST(pages AS BIGINT) AS pages_read, CAST(compares AS BIGINT) AS compares, CAST(sum(c) OVER (ORDER BY generation) AS BIGINT) AS found FROM o")
def m11(spark, sf_dir):
    arcs, goal = _dag(spark, sf_dir)
    log = IterLog()
    retrieve(_held(arcs, 16), [goal], log=log)
    return support.cumulative(log.frame(spark)).select("generation", "new_rows", "z_rows", "buckets_read", "pages_read", "compares", "found")


_RUN = "SELECT CAST(count(*) AS BIGINT) AS arcs, CAST((count(*) + 99) // 100 AS BIGINT) AS pages, CAST(max(m.d) + 1 AS BIGINT) AS iterations FROM x JOIN m ON x.postplace = m.place"
_REGIMES = f"r AS ({_RUN}), p AS (SELECT *, mem, 8 AS n FROM r, (SELECT unnest([12, 40, 100000]) AS mem))"


@query("m10_measured_conditions", Q.walk(Q.CYL, f"SELECT 9 * {Q._B} + i FROM range({Q._B}) t(i)", 10, "").rstrip() + ", f AS (SELECT CAST(max(k) * 8 AS DOUBLE) / sum(k) AS f FROM (SELECT x.preplace % 8 AS b, count(*) AS k FROM x JOIN m ON x.postplace = m.place GROUP BY 1)), " + _REGIMES + " SELECT CAST(mem AS INTEGER) AS mem, pages, iterations, CASE WHEN mem >= (f / n + 1) * pages + 1 THEN 'all_in_memory' WHEN mem >= f * d / n + 1 + n THEN 'one_read_per_iteration' ELSE 'multi_pass' END AS regime, CAST(CASE WHEN mem - 1 - n < 1 THEN 0 ELSE greatest(1, ceil(f * d / n / (mem - 1 - n))) END AS BIGINT) AS reads_per_bucket FROM p, f, (SELECT max((k + 99) // 100) AS d FROM (SELECT m.d, count(*) AS k FROM x JOIN m ON x.postplace = m.place GROUP BY 1))")
def m10(spark, sf_dir):
    """A run's own sizes (relevant part, largest frontier, uniformity) in the memory conditions, and the regime that they pick."""
    arcs, b = nets.cylinder_on_part(spark, sf_dir)
    found = retrieve(_held(arcs), spark.range(9 * b, 10 * b).toDF("postplace"))
    sizes = [r["new_arcs"] for r in _counts(found).collect()]  # one number a generation
    pages, delta = -(-sum(sizes) // 100), -(-max(sizes) // 100)
    hist = [r["rows"] for r in layout.histogram(found, "preplace", 8).collect()]
    f = max(hist) * 8 / sum(hist)
    rows = []
    for mem in (12, 40, 100_000):
        kind = "all_in_memory" if mem >= memory.condition2(pages, 8, f) else "one_read_per_iteration" if mem >= memory.mem_one_read(delta, 8, f) else "multi_pass"
        rows.append((mem, pages, len(sizes), kind, baselines.cost_multi_pass(pages, mem, 8, f, delta)))
    return spark.createDataFrame(rows, "mem int, pages long, iterations long, regime string, reads_per_bucket long")


@query("g2_small_cylinder", "SELECT x AS preplace, 2 * x + k AS trans, (x // 3 + 1) * 3 + (x % 3 + k) % 3 AS postplace FROM (SELECT CAST(unnest(range(6)) AS BIGINT) AS x), (SELECT CAST(unnest([0, 1]) AS BIGINT) AS k)")
def g2(spark, sf_dir):
    """Three levels of three places, two arcs in and out."""
    return nets.cylinder(spark, 3, 2, 3)


@query("h9_place_ids", "SELECT DISTINCT event_type AS name, CAST(1 AS BIGINT) AS ids FROM events")
def h9(spark, sf_dir):
    coded = layout.encode_places(nets.load(spark, sf_dir, "events"), "event_type")
    return coded.groupBy("name").agg(F.countDistinct("place_id").alias("ids"))


@query("h6_view_by_preplace", f"WITH x AS ({Q.DAG}) SELECT preplace, trans, postplace FROM x WHERE preplace % 8 IN (1, 5)")
def h6(spark, sf_dir):
    return layout.view_by_pre(_held(_dag(spark, sf_dir)[0]), [1, 5]).select(*layout.ARC_COLUMNS)


@query("p1_placement", "SELECT CAST(i AS INTEGER) AS bucket, CAST(i % 3 AS INTEGER) AS worker FROM range(8) t(i)")
def p1(spark, sf_dir):
    return parallel.placement(spark, 8, 3)


@query("m3_sizes", "SELECT pages, n, CAST(round(1.5 * pages / n * 1000) AS BIGINT) AS largest_milli, CAST(round(1.5 * pages * 0.25 / n * 1000) AS BIGINT) AS seed_milli, CAST(round((1.5 * pages / n + 1 + n) * 1000) AS BIGINT) AS one_read_milli FROM (SELECT unnest([1000, 10000, 100000]) AS pages), (SELECT unnest([8, 64]) AS n)")
def m3(spark, sf_dir):
    p, n = F.col("pages"), F.col("n")
    milli = lambda c, name: F.round(c * 1000).cast("long").alias(name)
    grid = spark.createDataFrame([(x, y) for x in (1000, 10000, 100000) for y in (8, 64)], "pages int, n int")
    return grid.select("pages", "n", milli(memory.largest_bucket(p, n, 1.5), "largest_milli"), milli(memory.seed_bucket_pages(p, n, 0.25, 1.5), "seed_milli"), milli(memory.mem_one_read(p, n, 1.5), "one_read_milli"))


@query("h8_buckets_and_m7_span", "SELECT pages, CAST(pow(2, round(log2(sqrt(pages)))) AS BIGINT) AS n, CAST(ceil((999 - sqrt(999 * 999 - 4.0 * pages)) / 2) AS BIGINT) AS least, CAST(floor((999 + sqrt(999 * 999 - 4.0 * pages)) / 2) AS BIGINT) AS greatest FROM (SELECT unnest([1000, 10000, 100000]) AS pages)")
def h8(spark, sf_dir):
    import math

    rows = [(p, memory.suggest_buckets(p, 1000), math.ceil(memory.feasible_n(p, 1000)[0]), math.floor(memory.feasible_n(p, 1000)[1])) for p in (1000, 10000, 100000)]
    return spark.createDataFrame(rows, "pages int, n long, least long, greatest long")


@query("m17_pages", f"WITH x AS ({Q.SUCC}) SELECT CAST(count(*) AS BIGINT) AS \"rows\", CAST((count(*) + 99) // 100 AS BIGINT) AS pages FROM x")
def m17(spark, sf_dir):
    return measures.pages(nets.succ_parts(spark, sf_dir))


@query("m18_reduction", Q.walk(Q.CONTAIN, G := Q.G_REGION, 5, "SELECT (SELECT count(*) FROM x) AS arcs, (SELECT count(DISTINCT trans) FROM x) AS rules, count(*) AS kept_arcs, count(DISTINCT x.trans) AS kept_rules, CAST(count(*) * 1000000 // (SELECT count(*) FROM x) AS BIGINT) AS kept_ppm FROM x JOIN m ON x.postplace = m.place"))
def m18(spark, sf_dir):
    grid = _held(nets.containment(spark, sf_dir))
    return measures.retrieval_ratio(retrieve(grid, [nets.REGION + 1]), grid.df)


@query("m20_fit_cylinder", f"WITH x AS ({Q.CYL}) SELECT count(DISTINCT preplace) AS sources, count(DISTINCT postplace) AS targets, count(*) AS arcs, CAST(count(*) * 1000 // count(DISTINCT preplace) AS BIGINT) AS d_milli, CAST(count(*) * 1000 // count(DISTINCT postplace) AS BIGINT) AS s_milli FROM x")
def m20(spark, sf_dir):
    return measures.fit_cylinder(nets.cylinder_on_part(spark, sf_dir)[0])


@query("m14_dedup_rows", Q.walk(Q.DAG, Q.G_DAG, 12, "SELECT CAST(x.preplace % 8 AS INTEGER) AS pre_bucket, CAST(count(*) AS BIGINT) AS \"rows\" FROM x JOIN m ON x.postplace = m.place GROUP BY 1"))
def m14(spark, sf_dir):
    arcs, goal = _dag(spark, sf_dir)
    found = retrieve(_held(arcs), [goal]).withColumn("pre_bucket", layout.bucket("preplace", 8))
    last = found.agg(F.max("generation")).first()[0]
    return measures.dedup_rows(found.where(F.col("generation") < last), found.where(F.col("generation") == last))


@query("m16_transfer_replay", f"WITH x AS ({Q.DAG}), z AS (SELECT postplace % 4 AS sender, preplace % 4 AS receiver, count(*) AS n FROM x GROUP BY 1, 2), s AS (SELECT (receiver - sender + 4) % 4 AS step, receiver, sender, n FROM z), l AS (SELECT step, max(CASE WHEN sender <> receiver THEN n ELSE 0 END) AS longest, sum(CASE WHEN sender <> receiver THEN n ELSE 0 END) AS moved, sum(CASE WHEN sender = receiver THEN n ELSE 0 END) AS kept FROM s GROUP BY 1) SELECT CAST(sum(longest) AS BIGINT) AS makespan, CAST(sum(moved) AS BIGINT) AS moved, CAST(sum(kept) AS BIGINT) AS kept FROM l")
def m16(spark, sf_dir):
    arcs, _ = _dag(spark, sf_dir)
    z = arcs.groupBy(layout.bucket("postplace", 4).alias("sender"), layout.bucket("preplace", 4).alias("receiver")).agg(F.count(F.lit(1)).alias("rows"))
    return parallel.simulate_transfers(z, parallel.transfer_schedule(spark, 4))


@query("s_census_rollup", f"WITH x AS ({Q.DAG}) SELECT CAST(postplace % 4 AS INTEGER) AS post_bucket, CAST(preplace % 4 AS INTEGER) AS pre_bucket, CAST(count(*) AS BIGINT) AS arcs FROM x GROUP BY ROLLUP (1, 2)")
def s_census(spark, sf_dir):
    return support.census(_dag(spark, sf_dir)[0], 4)


@query("s_census_cube", f"WITH x AS ({Q.DAG}) SELECT CAST(postplace % 4 AS INTEGER) AS post_bucket, CAST(preplace % 4 AS INTEGER) AS pre_bucket, CAST(count(*) AS BIGINT) AS arcs FROM x GROUP BY CUBE (1, 2)")
def s_cube(spark, sf_dir):
    return support.census(_dag(spark, sf_dir)[0], 4, "cube")


@query("s_top_places", f"WITH x AS ({Q.SUCC}) SELECT postplace AS place, CAST(count(*) AS BIGINT) AS arcs FROM x GROUP BY 1 ORDER BY arcs DESC, place LIMIT 10")
def s_top(spark, sf_dir):
    return support.top_places(nets.succ_parts(spark, sf_dir))


@query("s_rank_places", f"WITH x AS ({Q.CONTAIN}), c AS (SELECT postplace AS place, CAST(count(*) AS BIGINT) AS arcs, CAST(postplace % 8 AS INTEGER) AS bucket FROM x GROUP BY 1) SELECT *, CAST(dense_rank() OVER (PARTITION BY bucket ORDER BY arcs DESC) AS INTEGER) AS rank FROM c")
def s_rank(spark, sf_dir):
    return support.rank_places(nets.containment(spark, sf_dir))


@query("s_range_join", "SELECT o_orderkey, n_nationkey FROM orders JOIN nation ON o_custkey BETWEEN n_nationkey * 40 AND n_nationkey * 40 + 25")
def s_range(spark, sf_dir):
    spans = nets.load(spark, sf_dir, "nation").select("n_nationkey", (F.col("n_nationkey") * 40).alias("low"), (F.col("n_nationkey") * 40 + 25).alias("high"))
    return support.range_join(nets.load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey"), spans, "o_custkey", "low", "high", 32).select("o_orderkey", "n_nationkey")


@query("s_asof_join", "SELECT e.event_id, p.value AS last_purchase FROM events e ASOF LEFT JOIN (SELECT user_id, ts, max(value) AS value FROM events WHERE event_type = 'purchase' GROUP BY 1, 2) p ON e.user_id = p.user_id AND e.ts >= p.ts WHERE e.event_type = 'error'")
def s_asof(spark, sf_dir):
    events = nets.load(spark, sf_dir, "events")
    left = events.where("event_type = 'error'").select("event_id", "user_id", "ts")
    right = events.where("event_type = 'purchase'").groupBy("user_id", "ts").agg(F.max("value").alias("last_purchase"))
    return support.asof_join(left, right, "user_id", "ts", "ts", "last_purchase").select("event_id", "last_purchase")


_PIVOT = " SELECT CAST(generation AS INTEGER) AS generation, CAST(compares AS BIGINT) AS grid, CAST(front * t AS BIGINT) AS \"index\", CAST(known * t AS BIGINT) AS naive, CAST(front * t AS BIGINT) AS scan FROM o"


@query("s_pivot_methods", Q.walk(Q.DAG, Q.G_DAG, 12, "").rstrip() + _IO.format(n=8) + _PIVOT)
def s_pivot(spark, sf_dir):
    arcs, goal = _dag(spark, sf_dir)
    return support.compare_methods(baselines.compare(_held(arcs), [goal], ["grid", "scan", "naive", "index"]))


@query("c4_min_along_path", Q.PAIRS.replace("p(source, target, hops) AS (SELECT preplace, postplace, 1 FROM x UNION SELECT x.preplace, p.target, hops + 1 FROM", "p(source, target, hops, v) AS (SELECT preplace, postplace, 1, trans FROM x UNION SELECT x.preplace, p.target, hops + 1, least(p.v, x.trans) FROM") + " SELECT source, target, CAST(hops AS INTEGER) AS hops, CAST(min(v) AS DOUBLE) AS value FROM p WHERE source = 4000000000005 GROUP BY 1, 2, 3")
def c4(spark, sf_dir):
    return closure(build_grid(nets.containment(spark, sf_dir)), {"source": nets.ORDER + 5}, agg=("min", "trans"))


@query("s_approx_places", "SELECT TRUE AS near")
def s_approx(spark, sf_dir):
    """The approximate number of places is within a twentieth of the exact one."""
    arcs = nets.succ_parts(spark, sf_dir)
    exact = arcs.agg(F.countDistinct("preplace").alias("n"))
    return support.approx_places(arcs).crossJoin(exact).select((F.abs(F.col("sources") - F.col("n")) <= 0.05 * F.col("n") + 10).alias("near"))


@query("s_grouping_sets", f"WITH x AS ({Q.DAG}) SELECT CAST(postplace % 4 AS INTEGER) AS post_bucket, CAST(preplace % 4 AS INTEGER) AS pre_bucket, CAST(count(*) AS BIGINT) AS arcs FROM x GROUP BY GROUPING SETS ((1), (2), ())")
def s_sets(spark, sf_dir):
    return support.census(_dag(spark, sf_dir)[0], 4, "sets")


@query("s_set_operations", f"WITH x AS ({Q.SUCC}), a AS (SELECT DISTINCT preplace AS place FROM x), b AS (SELECT DISTINCT postplace FROM x) SELECT CAST((SELECT count(*) FROM (SELECT place FROM a INTERSECT SELECT * FROM b)) AS BIGINT) AS inner_places, CAST((SELECT count(*) FROM (SELECT place FROM a EXCEPT SELECT * FROM b)) AS BIGINT) AS sources, CAST((SELECT count(*) FROM (SELECT * FROM b EXCEPT SELECT * FROM a)) AS BIGINT) AS sinks")
def s_sets_of_places(spark, sf_dir):
    return support.place_kinds(nets.succ_parts(spark, sf_dir))


@query("s_monthly_rules", "SELECT CAST(date_trunc('month', o_orderdate) AS DATE) AS month, CAST(count(*) AS BIGINT) AS arcs, CAST(max(datediff('day', date_trunc('month', o_orderdate), o_orderdate)) AS INTEGER) AS last_day FROM orders GROUP BY 1")
def s_months(spark, sf_dir):
    return support.by_month(nets.load(spark, sf_dir, "orders"), "o_orderdate")


@query("s_json_weights", "SELECT event_type, CAST(sum(CAST(json_extract(props, '$.k') AS BIGINT)) AS BIGINT) AS weight FROM events GROUP BY 1")
def s_json(spark, sf_dir):
    props = F.from_json("props", "k long")["k"]
    return nets.load(spark, sf_dir, "events").groupBy("event_type").agg(F.sum(props).alias("weight"))

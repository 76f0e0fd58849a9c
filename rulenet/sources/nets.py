"""Nets on the given tables: preplace, trans, postplace (BIGINT), distinct, without null ends."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Added to keys so that relations don't share ids in the containment net.
CUSTOMER, NATION, REGION, ORDER, SUPPLIER = (k * 10**12 for k in range(1, 6))


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _arcs(df: DataFrame) -> DataFrame:
    return df.select(*[F.col(c).cast("long").alias(c) for c in ("preplace", "trans", "postplace")]).where("preplace is not null and postplace is not null").distinct()


def successor_net(df: DataFrame, key: str, partition: str, order: list[str], trans: str | None = None) -> DataFrame:
    """Arc from each row's key to the next row's, by partition and full order."""
    nxt = F.lead(key).over(Window.partitionBy(partition).orderBy(*order))
    return _arcs(df.select(F.col(key).alias("preplace"), F.col(trans or partition).alias("trans"), nxt.alias("postplace")))


def succ_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return successor_net(load(spark, sf_dir, "lineitem"), "l_partkey", "l_orderkey", ["l_linenumber", "l_partkey", "l_suppkey"])


def succ_dag(spark: SparkSession, sf_dir: str) -> DataFrame:
    return succ_parts(spark, sf_dir).where("preplace < postplace")


def event_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    return successor_net(load(spark, sf_dir, "events"), "event_id", "user_id", ["ts", "event_id"])


def conv_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    turns = load(spark, sf_dir, "conversations").select("conv_id", "turn", (F.col("conv_id") * 100 + F.col("turn")).alias("place"))
    return successor_net(turns, "place", "conv_id", ["turn"])


#: Event types in alphabetical order are places 1, 2, ...
EVENT_TYPES = ["click", "error", "purchase", "signup", "view"]


def type_id(column: str):
    """Place of an event type: its position, or a hash for a type that isn't listed."""
    return F.coalesce(*[F.when(F.col(column) == t, F.lit(k + 1).cast("long")) for k, t in enumerate(EVENT_TYPES)], F.abs(F.xxhash64(column)) + 1000)


def type_states(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = load(spark, sf_dir, "events").select("user_id", "ts", "event_id", type_id("event_type").alias("state"))
    return successor_net(rows, "state", "user_id", ["ts", "event_id"])


def containment(spark: SparkSession, sf_dir: str) -> DataFrame:
    """order -> customer -> nation -> region and supplier -> nation."""
    o, c, n, s = (load(spark, sf_dir, t) for t in ("orders", "customer", "nation", "supplier"))
    parts = [
        c.select((F.col("c_custkey") + CUSTOMER).alias("preplace"), F.lit(1).alias("trans"), (F.col("c_nationkey") + NATION).alias("postplace")),
        s.select((F.col("s_suppkey") + SUPPLIER).alias("preplace"), F.lit(2).alias("trans"), (F.col("s_nationkey") + NATION).alias("postplace")),
        n.select((F.col("n_nationkey") + NATION).alias("preplace"), F.lit(3).alias("trans"), (F.col("n_regionkey") + REGION).alias("postplace")),
        o.select((F.col("o_orderkey") + ORDER).alias("preplace"), F.lit(4).alias("trans"), (F.col("o_custkey") + CUSTOMER).alias("postplace")),
    ]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return _arcs(out)


def page_links(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """(arcs page -> href, dictionary name, place_id); page ids are made negative so that they share none with hashes kept positive."""
    links = load(spark, sf_dir, "pages").select("page_id", F.explode(F.expr("regexp_extract_all(html, 'href=\"([^\"]+)\"', 1)")).alias("name")).distinct()
    coded = links.withColumn("place_id", F.xxhash64("name").bitwiseAND(F.lit((1 << 62) - 1)))
    return _arcs(coded.select((-F.col("page_id") - 1).alias("preplace"), F.lit(1).alias("trans"), F.col("place_id").alias("postplace"))), coded.select("name", "place_id").distinct()


def _cylinder(nodes: DataFrame, node: str, b, d: int, h: int, stride: int) -> DataFrame:
    x = F.col(node).cast("long")
    level = F.floor(x / b).cast("long")
    k = F.explode(F.sequence(F.lit(0), F.lit(d - 1))).alias("k")
    arcs = nodes.select(x.alias("x"), level.alias("level"), k).where(F.col("level") < h - 1)
    return _arcs(arcs.select(F.col("x").alias("preplace"), (F.col("x") * d + F.col("k")).alias("trans"), ((F.col("level") + 1) * b + (F.col("x") % b + stride * F.col("k")) % b).alias("postplace")))


def cylinder(spark: SparkSession, b: int, d: int, h: int, stride: int = 1) -> DataFrame:
    """h levels of b places; every place but the last level's has d output arcs, every one but the first's d inputs."""
    return _cylinder(spark.range(b * h), "id", b, d, h, stride)


def cylinder_on_part(spark: SparkSession, sf_dir: str, h: int = 10, d: int = 2, stride: int = 7) -> tuple[DataFrame, int]:
    """(arcs, b): the places are the part keys, b of them a level."""
    part = load(spark, sf_dir, "part").select("p_partkey")
    b = part.count() // h
    return _cylinder(part, "p_partkey", b, d, h, stride), b


#: Rules on the given tables.
PARTIES_TEXT = """module parties target billable(pkey, ptype)
rule w1: supplier(x) => + party(pkey = x.s_suppkey, ptype = 'S')
rule w2: customer(x) => + party(pkey = x.c_custkey, ptype = 'C')
rule w3: party(x) => + billable(pkey = x.pkey, ptype = x.ptype)
rule w4: supplier(x) => - billable(pkey = x.s_suppkey, ptype = 'S')
"""

#: Quantified inputs, a rule without inputs that inserts a constant, and a condition on it.
QUANTIFIED_TEXT = """module quantified target far_customer(ckey)
rule q1: always => + far_from(rkey = 2)
rule q2: customer(c), some orders(o) where o.o_custkey = c.c_custkey => + buyer(ckey = c.c_custkey, nkey = c.c_nationkey)
rule q3: nation(n), far_from(f) where n.n_regionkey > f.rkey => + far_nation(nkey = n.n_nationkey)
rule q4: buyer(b), far_nation(m) where b.nkey = m.nkey => + far_customer(ckey = b.ckey)
"""

TPCH_TEXT = """module tpch target billable(pkey, ptype)
rule r1: supplier(s) => + party(pkey = s.s_suppkey, ptype = 'S')
rule r2: customer(c) => + party(pkey = c.c_custkey, ptype = 'C')
rule r3: party(p) => + billable(pkey = p.pkey, ptype = p.ptype)
rule r4: supplier(s) => - billable(pkey = s.s_suppkey, ptype = 'S')
rule r5: nation(n), region(r) where n.n_regionkey = r.r_regionkey => + located_in(ik = 'N', ikey = CAST(n.n_nationkey AS BIGINT), ok = 'R', okey = CAST(r.r_regionkey AS BIGINT))
rule r6: customer(c) => + located_in(ik = 'C', ikey = c.c_custkey, ok = 'N', okey = CAST(c.c_nationkey AS BIGINT))
rule r7: supplier(s) => + located_in(ik = 'S', ikey = s.s_suppkey, ok = 'N', okey = CAST(s.s_nationkey AS BIGINT))
rule r8: located_in(a) => + within(ik = a.ik, ikey = a.ikey, ok = a.ok, okey = a.okey)
rule r9: located_in(a), within(b) where a.ok = b.ik AND a.okey = b.ikey => + within(ik = a.ik, ikey = a.ikey, ok = b.ok, okey = b.okey)
rule r10: orders(o), customer(c) where o.o_custkey = c.c_custkey => + cust_order(ckey = c.c_custkey, okey = o.o_orderkey)
rule r11: lineitem(l), cust_order(x) where l.l_orderkey = x.okey => + cust_item(ckey = x.ckey, pkey = l.l_partkey)
rule r12: part(p), cust_item(i) where p.p_partkey = i.pkey => + brand_buyer(ckey = i.ckey, brand = p.p_brand)
rule r13: events(e) => + active_user(ukey = e.user_id)
rule r14: customer(c), not active_user(u) on u.ukey = c.c_custkey => + dormant(ckey = c.c_custkey)
rule r15: brand_buyer(b), dormant(d) where b.ckey = d.ckey => + winback(ckey = b.ckey, brand = b.brand)
rule r16: winback(w) => - billable(pkey = w.ckey, ptype = 'C')
"""

"""The rule base: places, transitions and arcs as tables in a folder, changed a module at a time.

A change writes its module to a folder of its own and then commits by one small
file: the catalogue's next version, a row for each module that the base then
holds.  A base that is opened again reads the newest version; older ones can be
restored until ``vacuum`` empties the folders that no version needs any more.
Two writers that commit the same version are noticed by the next reader.
"""

from __future__ import annotations

import uuid
from dataclasses import dataclass

from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rulenet.compile import Net, compile_module, decompile, name_id
from rulenet.functions.measures import degrees
from rulenet.lang import write_module
from rulenet.model import ARC, PLACE, TRANSITION, Module
from rulenet.plans.layout import ARC_COLUMNS, Grid, append_arcs, build_grid, open_grid, scratch

_TABLES = {"place": PLACE, "transition": TRANSITION, "arc": ARC, "source": "module string, text string"}
_CATALOGUE = "version int, writer string, module string, folder string, target string, attributes array<string>, rules array<string>"
_GRIDS = "n int, folder string, version int, modules array<string>"


class IntegrityError(ValueError):
    """A change that would leave the rule base with violations."""


class RuleBase:
    """Modules of rules under ``path``.

    Adding a module that is there replaces it.  ``facts`` names the relations
    that hold stored facts, which no rule may write.  A change with violations is
    refused unless ``enforce`` is off.
    """

    def __init__(self, spark: SparkSession, path: str | None = None, facts: tuple[str, ...] = ()):
        self.spark, self.path, self.facts = spark, (path or scratch(spark, "rulebase")).rstrip("/"), tuple(facts)
        self.version, self.held = self._committed()

    # the catalogue

    def _rows(self, name: str, schema: str) -> DataFrame:
        empty = self.spark.createDataFrame([], schema)
        try:
            return self.spark.read.schema(empty.schema).parquet(f"{self.path}/{name}")
        except AnalysisException as e:
            if e.getCondition() != "PATH_NOT_FOUND":
                raise
            return empty

    def versions(self) -> DataFrame:
        """version, module, folder of all committed versions."""
        return self._rows("catalogue", _CATALOGUE).select("version", "module", "folder")

    def _committed(self, version: int | None = None) -> tuple[int, dict[str, tuple]]:
        log = self._rows("catalogue", _CATALOGUE)
        last = log.agg(F.max("version").alias("v")).first()["v"] if version is None else version
        rows = log.where(F.col("version") == last).collect() if last else []
        if len({r["writer"] for r in rows}) > 1:
            raise RuntimeError(f"two writers committed version {last}")
        return last or 0, {r["module"]: (r["folder"], r["target"], tuple(r["attributes"] or ()), tuple(r["rules"] or ())) for r in rows if r["module"] is not None}

    def _commit(self, held: dict[str, tuple]) -> None:
        writer, version = uuid.uuid4().hex, self.version + 1
        rows = [(version, writer, m, *x[:2], list(x[2]), list(x[3])) for m, x in held.items()] or [(version, writer, None, None, None, None, None)]
        self.spark.createDataFrame(rows, _CATALOGUE).coalesce(1).write.mode("append").parquet(f"{self.path}/catalogue")
        self.version, self.held = version, held

    @property
    def modules(self) -> list[str]:
        return list(self.held)

    # changes

    def add(self, module: Module, text: str | None = None, enforce: bool = True) -> RuleBase:
        """Add or replace a module; ``text`` is kept as the user gave it."""
        net, folder = compile_module(self.spark, module), f"{module.name}-{uuid.uuid4().hex}"
        held = {**self.held, module.name: (folder, module.target, module.attributes, tuple(r.name for r in module.rules))}
        source = self.spark.createDataFrame([(module.name, text if text is not None else write_module(module))], _TABLES["source"])
        for table, df in (("place", net.place), ("transition", net.transition), ("arc", net.arc), ("source", source)):
            df.coalesce(1).write.parquet(f"{self.path}/{table}/{folder}")
        if enforce:
            found = violations(self._net(held), self.facts).limit(20).collect()
            if found:
                raise IntegrityError("; ".join(f"{r['problem']}: {r['name'] or r['id']}" for r in found))
        self._commit(held)
        return self

    def remove(self, name: str) -> RuleBase:
        if name not in self.held:
            raise KeyError(name)
        self._commit({m: x for m, x in self.held.items() if m != name})
        return self

    def restore(self, version: int) -> RuleBase:
        """Make an older version the newest one."""
        _, held = self._committed(version)
        self._commit(held)
        return self

    def vacuum(self) -> list[str]:
        """Empty the folders of modules that the newest version doesn't hold; older versions are then gone."""
        kept = {x[0] for x in self.held.values()}
        gone = [r["folder"] for r in self.versions().select("folder").distinct().collect() if r["folder"] and r["folder"] not in kept]
        for folder in gone:
            for table, schema in _TABLES.items():
                self.spark.createDataFrame([], schema).write.mode("overwrite").parquet(f"{self.path}/{table}/{folder}")
        return gone

    # content

    def _read(self, name: str, held: dict[str, tuple] | None = None) -> DataFrame:
        empty = self.spark.createDataFrame([], _TABLES[name])
        paths = [f"{self.path}/{name}/{x[0]}" for x in (self.held if held is None else held).values()]
        return self.spark.read.schema(empty.schema).parquet(*paths) if paths else empty

    def source(self) -> DataFrame:
        return self._read("source")

    def _net(self, held: dict[str, tuple]) -> Net:
        """The net of some modules; a relation that any of them derives is derived."""
        place = self._read("place", held).groupBy("place_id", "name").agg(F.when(F.max(F.col("kind") == "derived"), "derived").otherwise(F.first("kind")).alias("kind"), F.min("module").alias("module"))
        return Net(place, self._read("transition", held), self._read("arc", held))

    def net(self) -> Net:
        return self._net(self.held)

    def as_modules(self) -> list[Module]:
        """The modules again, from the stored net and the catalogue alone."""
        heads = [Module(m, x[1], x[2], ()) for m, x in self.held.items()]
        order = {m: {r: k for k, r in enumerate(x[3])} for m, x in self.held.items()}
        plain = decompile(self.net(), heads)
        return [Module(m.name, m.target, m.attributes, tuple(sorted(m.rules, key=lambda r: order[m.name][r.name]))) for m in plain]

    def grid(self, n: int = 8, **options) -> Grid:
        return build_grid(self.net().arc, n, **options)

    def kept_grid(self, n: int = 8) -> Grid:
        """The stored grid of the base: opened, or brought up to the newest version.

        Modules added since it was stored are appended, reading the buckets that
        their arcs touch and no others; after a removal or a replacement it is laid
        out anew.
        """
        now = sorted(x[0] for x in self.held.values())
        known = self._rows("grids", _GRIDS).where(F.col("n") == n).orderBy(F.desc("version")).limit(1).collect()
        row = known[0] if known else None
        if row is not None and sorted(row["modules"]) == now:
            return open_grid(self.spark, row["folder"], n, n)
        if row is not None and set(row["modules"]) <= set(now):
            new = [f"{self.path}/arc/{f}" for f in now if f not in set(row["modules"])]
            grid, folder = append_arcs(open_grid(self.spark, row["folder"], n, n), self.spark.read.parquet(*new).select(*ARC_COLUMNS)), row["folder"]
        else:
            folder = f"{self.path}/grid-{n}-{uuid.uuid4().hex}"
            grid = build_grid(self.net().arc.select(*ARC_COLUMNS), n, form="parquet", path=folder)
        self.spark.createDataFrame([(n, folder, self.version, now)], _GRIDS).coalesce(1).write.mode("append").parquet(f"{self.path}/grids")
        return grid

    def compiled(self) -> DataFrame:
        """Pre-compiled information of each place: kind, degrees, its bucket among eight and its stratum."""
        from rulenet.operators.evaluate import strata

        net = self.net()
        rules = [r for m in self.as_modules() for r in m.rules]
        level = self.spark.createDataFrame([(name, k) for k, group in enumerate(strata(rules), 1) for name in group], "name string, stratum int")
        joined = net.place.join(degrees(net.arc), net.place["place_id"] == F.col("place"), "left").join(F.broadcast(level), "name", "left")
        return joined.select("place_id", "name", "kind", F.coalesce("n_in", F.lit(0)).alias("n_in"), F.coalesce("n_out", F.lit(0)).alias("n_out"), F.pmod("place_id", F.lit(8)).cast("int").alias("bucket8"), F.coalesce("stratum", F.lit(0)).alias("stratum"))

    def check(self) -> DataFrame:
        return violations(self.net(), self.facts)

    def register(self, relevant: DataFrame | None = None) -> RuleBase:
        """Views place, transition, arc (and relevant, if given) for queries in SQL."""
        net = self.net()
        for name, df in (("place", net.place), ("transition", net.transition), ("arc", net.arc), ("relevant", relevant)):
            if df is not None:
                df.createOrReplaceTempView(name)
        return self

    def sql(self, text: str, relevant: DataFrame | None = None) -> DataFrame:
        self.register(relevant)
        return self.spark.sql(text)


def violations(net: Net, facts: tuple[str, ...] = ()) -> DataFrame:
    """problem, id, name of each violation: shared ids, dangling arcs, arcs without a rule, stored relations that are written."""
    shared = net.place.groupBy("place_id").agg(F.countDistinct("name").alias("n"), F.min("name").alias("name")).where("n > 1").select(F.lit("shared id").alias("problem"), F.col("place_id").alias("id"), "name")
    twice = net.transition.groupBy("trans_id").agg(F.count(F.lit(1)).alias("n"), F.min("rule_name").alias("name")).where("n > 1").select(F.lit("shared id"), F.col("trans_id"), "name")
    known = net.place.select("place_id")
    ends = net.arc.select(F.col("preplace").alias("place_id")).union(net.arc.select("postplace")).distinct()
    dangling = ends.join(known, "place_id", "left_anti").select(F.lit("dangling arc"), "place_id", F.lit(None).cast("string"))
    loose = net.arc.join(net.transition, net.arc["trans"] == net.transition["trans_id"], "left_anti").select(F.lit("arc without rule"), "trans", F.lit(None).cast("string")).distinct()
    base = F.col("kind").isin("base", "true") | F.col("name").isin(*facts) if facts else F.col("kind").isin("base", "true")
    written = net.place.where(base).join(net.arc.select(F.col("postplace").alias("place_id")).distinct(), "place_id", "left_semi").select(F.lit("base relation written"), "place_id", "name")
    return shared.union(twice).union(dangling).union(loose).union(written)


@dataclass
class QueryNet:
    """A query as a net: its own transition, and the arcs that can contribute to its result place."""

    transition: DataFrame
    arc: DataFrame
    result: int


def query_net(base: RuleBase, goals: list[str], where: str | None = None, result: str = "result", n: int = 8) -> QueryNet:
    """The least net of a query: the arcs that are relevant to its goals and the query's own, one from each goal to the result place.

    ``where`` is the inscription of the query's transition.
    """
    from rulenet.operators.retrieve import retrieve

    spark, trans, place = base.spark, name_id(f"query.{result}"), name_id(result)
    relevant = retrieve(base.grid(n), [name_id(g) for g in goals]).select(*ARC_COLUMNS)
    own = spark.createDataFrame([(name_id(g), trans, place) for g in goals], "preplace long, trans long, postplace long")
    inputs = [(g, f"g{k}", "pos", "free", None) for k, g in enumerate(goals)]
    transition = spark.createDataFrame([(trans, "query", result, where or "", inputs, [("+", result, {})])], TRANSITION)
    return QueryNet(transition, relevant.unionByName(own), place)


def update_net(base: RuleBase, relation: str, n: int = 8) -> DataFrame:
    """What an update of a relation can change: the forward view of the net."""
    from rulenet.operators.retrieve import impact

    return impact(base.grid(n), [name_id(relation)])

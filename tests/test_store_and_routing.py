"""The rule base across objects, refusals, routed generations and the guards of the loops."""

import pytest
from pyspark.sql import functions as F

from rulenet.lang import parse_module
from rulenet.operators.evaluate import evaluate
from rulenet.operators.retrieve import prune_unproductive, retrieve
from rulenet.operators.routed import exchanges, expand, retrieve_routed, write_generation
from rulenet.plans import layout as L
from rulenet.store import IntegrityError, RuleBase

ARC = "preplace long, trans long, postplace long"
ONE = parse_module("module one target t\nrule a: customer(c) => + t(k = c.c_custkey)")
TWO = parse_module("module two target u\nrule b: t(x) => + u(k = x.k)")
BAD = parse_module("module bad target customer\nrule c: t(x) => + customer(c_custkey = x.k)")


def arcs_of(base):
    return sorted(map(tuple, base.net().arc.select("preplace", "trans", "postplace").collect()))


def test_a_base_that_is_opened_again(spark, tmp_path):
    path = (tmp_path / "base").as_uri()
    first = RuleBase(spark, path, facts=("customer",)).add(ONE)
    first.kept_grid(2)
    first.add(TWO)
    again = RuleBase(spark, path)
    assert (again.modules, again.version) == (["one", "two"], 2) and arcs_of(again) == arcs_of(first) and len(arcs_of(first)) == 2
    assert again.as_modules() == [ONE, TWO]
    grid = again.kept_grid(2)
    assert sorted(map(tuple, grid.df.select("preplace", "trans", "postplace").collect())) == arcs_of(first)
    again.remove("one")
    third = RuleBase(spark, path)
    assert third.modules == ["two"] and len(arcs_of(third)) == 1 and third.kept_grid(2).df.count() == 1
    assert len(arcs_of(RuleBase(spark, path).restore(2))) == 2
    fourth = RuleBase(spark, path).remove("two")
    assert len(fourth.vacuum()) == 1
    assert spark.read.parquet(f"{path}/arc/*").count() == 1
    with pytest.raises(KeyError):
        fourth.remove("two")
    fourth.remove("one")
    assert RuleBase(spark, path).modules == [] and RuleBase(spark, path).net().arc.count() == 0


def test_a_change_with_violations_is_refused(spark, tmp_path):
    base = RuleBase(spark, (tmp_path / "base").as_uri(), facts=("customer",)).add(ONE)
    with pytest.raises(IntegrityError, match="base relation written: customer"):
        base.add(BAD)
    assert RuleBase(spark, base.path).modules == ["one"]
    base.add(BAD, enforce=False)
    assert [r["problem"] for r in base.check().collect()] == ["base relation written"]


def test_two_writers_of_one_version_are_noticed(spark, tmp_path):
    path = (tmp_path / "base").as_uri()
    a, b = RuleBase(spark, path), RuleBase(spark, path)
    a.add(ONE)
    b.add(TWO)
    with pytest.raises(RuntimeError, match="two writers"):
        RuleBase(spark, path)


def test_neither_side_of_a_routed_join_moves(spark):
    arcs = [(k, 1, k + 1) for k in range(40)] + [(k, 2, k + 7) for k in range(30)]
    grid = L.build_grid(spark.createDataFrame(arcs, ARC), 4, form="bucketed")
    name = grid.path + "_generations"
    write_generation(grid.df.where("postplace > 20"), 0, name, 4)
    write_generation(grid.df.where("postplace <= 20"), 1, name, 4)
    for g in (0, 1):
        assert exchanges(expand(grid, name, g)) == 0
    moved = grid.df.join(spark.range(50).select(F.col("id").alias("postplace")).hint("merge"), "postplace", "left_semi")
    assert exchanges(moved) == 1  # what the count would show otherwise
    want = sorted(map(tuple, retrieve(grid, [40, 13]).collect()))
    assert sorted(map(tuple, retrieve_routed(grid, [40, 13]).collect())) == want and want
    assert retrieve_routed(grid, []).count() == retrieve_routed(grid, [-5]).count() == 0
    with pytest.raises(ValueError):
        retrieve_routed(L.build_grid(spark.createDataFrame(arcs, ARC), 4), [40])


def test_incomplete_results_are_errors(spark):
    arcs = spark.createDataFrame([(k, k, k + 1) for k in range(6)], ARC)
    with pytest.raises(RuntimeError):
        retrieve(L.build_grid(arcs, 2), [6], max_generations=2)
    with pytest.raises(RuntimeError):
        prune_unproductive(arcs, spark.createDataFrame([(0,)], "place long"), max_rounds=2)
    assert prune_unproductive(arcs, spark.createDataFrame([(0,)], "place long")).count() == 6
    facts = {"edge": spark.createDataFrame([(k, k + 1) for k in range(6)], "a long, b long")}
    walk = parse_module("module m target p\nrule s: edge(e) => + p(a = e.a, b = e.b)\nrule n: p(x), edge(e) where x.b = e.a => + p(a = x.a, b = e.b)")
    with pytest.raises(RuntimeError):
        evaluate(spark, walk, facts.__getitem__, "p", max_rounds=2)
    assert evaluate(spark, walk, facts.__getitem__, "p").count() == 21


def test_a_rule_that_is_a_product_is_refused(spark):
    facts = {"edge": spark.createDataFrame([(1, 2)], "a long, b long")}
    for where in ("", " where x.a = 1 AND y.a = 1"):
        with pytest.raises(ValueError, match="ties"):
            evaluate(spark, parse_module(f"module m target p\nrule s: edge(x), edge(y){where} => + p(a = x.a, b = y.b)"), facts.__getitem__, "p")

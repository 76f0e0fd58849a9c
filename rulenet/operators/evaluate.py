"""Evaluation of rules: forward chaining by algebra, stratum by stratum, semi-naive within one.

Inserts of a stratum come first, then the deletes of the relations it derives,
once.  A relation that is negated or deleted from must lie in a lower stratum
than what reads the outcome; a cycle through either is refused.
"""

from __future__ import annotations

import re
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rulenet.lang import variables
from rulenet.model import Action, Module, Range, Rule
from rulenet.operators.retrieve import materialise


def strata(rules: list[Rule]) -> list[list[str]]:
    """Derived relations in evaluation order; relations of one list depend on each other."""
    derived = {a.rel for r in rules for a in r.actions}
    level = dict.fromkeys(derived, 0)
    for turn in range(len(derived) + 2):
        changed = False
        for r in rules:
            for a in r.actions:
                for i in r.inputs:
                    if i.rel in derived:
                        least = level[i.rel] + (1 if i.negative or (a.op == "-" and i.rel != a.rel) else 0)
                        if level[a.rel] < least:
                            level[a.rel], changed = least, True
        if not changed:
            break
    else:
        raise ValueError("negation or deletion inside a cycle")
    edges = {(i.rel, a.rel) for r in rules for a in r.actions for i in r.inputs if i.rel in derived}
    reach = {d: {d} for d in derived}
    while True:
        grown = {d: reach[d].union(*(reach[b] for a, b in edges if a == d)) if any(a == d for a, _ in edges) else reach[d] for d in derived}
        if grown == reach:
            break
        reach = grown
    order, done = [], set()
    for d in sorted(derived, key=lambda x: (level[x], sum(x in reach[y] for y in derived), x)):
        if d not in done:
            same = sorted(x for x in derived if x in reach[d] and d in reach[x])
            order.append(same)
            done.update(same)
    return order


def _prefixed(df: DataFrame, var: str) -> DataFrame:
    return df.alias(var)


def body(rule: Rule, relation: Callable[[str], DataFrame], replaced: dict[str, DataFrame] | None = None) -> DataFrame:
    """Join of the rule's inputs under its condition; ``replaced`` gives an input variable another table (a delta)."""
    replaced = replaced or {}
    free = [i for i in rule.inputs if not i.negative and i.binding == "free"]
    bound = [i for i in rule.inputs if not i.negative and i.binding == "bound"]
    get: Callable[[Range], DataFrame] = lambda i: _prefixed(replaced.get(i.var, None) or relation(i.rel), i.var)
    if not free:
        raise ValueError(f"{rule.name}: no free input")
    out, seen = get(free[0]), {free[0].var}
    for i in free[1:]:
        # some part of the condition must tie the input to those before it, or the product would be a true one
        if not any(i.var in used and used & seen for used in map(variables, re.split(r"\s+AND\s+", rule.where or "", flags=re.I))):
            raise ValueError(f"{rule.name}: no condition ties {i.var} to the inputs before it")
        seen.add(i.var)
        out = out.crossJoin(get(i))  # the condition below turns it into a join with keys
    condition = F.expr(rule.where) if rule.where else F.lit(True)
    if bound:
        for i in bound:
            out = out.join(get(i), condition, "left_semi")
    elif rule.where:
        out = out.where(condition)
    for i in rule.inputs:
        if i.negative:
            out = out.join(get(i), F.expr(i.on), "left_anti")
    return out


def produced(rule: Rule, action: Action, relation: Callable[[str], DataFrame], spark: SparkSession, replaced: dict[str, DataFrame] | None = None) -> DataFrame:
    """Distinct tuples that an action writes; an action of a rule without inputs is ground."""
    columns = [F.expr(e).alias(k) for k, e in action.assign]
    if not rule.inputs:
        return spark.range(1).select(*columns)
    return body(rule, relation, replaced).select(*columns).distinct()


def evaluate(spark: SparkSession, rules: Module | list[Rule], facts: Callable[[str], DataFrame], goal: str | None = None, max_rounds: int = 10_000) -> DataFrame | dict[str, DataFrame]:
    """Content of the goal, or of every derived relation."""
    rules = list(rules.rules) if isinstance(rules, Module) else rules
    derived = {a.rel for r in rules for a in r.actions}
    known: dict[str, DataFrame] = {}
    names: dict[str, list[str]] = {}
    for r in rules:
        for a in r.actions:
            names.setdefault(a.rel, [k for k, _ in a.assign])

    def relation(name: str) -> DataFrame:
        return known[name] if name in known else facts(name)

    def keep(df: DataFrame, name: str) -> tuple[DataFrame, int]:
        out, n, _ = materialise(df.select(*names[name]).withColumn("pre_bucket", F.lit(0)), 1, "one_read_per_iteration", name)
        return out.drop("pre_bucket"), n

    for group in strata(rules):
        writers = [(r, a) for r in rules for a in r.actions if a.op == "+" and a.rel in group]
        recursive = [(r, a, i) for r, a in writers for i in r.inputs if i.rel in group and not i.negative]
        delta: dict[str, DataFrame] = {}
        for name in group:
            start = None
            for r, a in writers:
                if a.rel == name and not any(i.rel in group for i in r.inputs):
                    new = produced(r, a, relation, spark).select(*names[name])
                    start = new if start is None else start.union(new)
            if start is None:
                shape = next(a for r, a in writers if a.rel == name) if any(a.rel == name for _, a in writers) else None
                if shape is None:
                    raise ValueError(f"nothing inserts into {name}")
                continue
            delta[name], _ = keep(start.distinct(), name)
            known[name] = delta[name]
        for _ in range(max_rounds if recursive else 0):
            fresh: dict[str, DataFrame] = {}
            for r, a, i in recursive:
                if i.rel in delta and all(x.rel not in group or x.rel in known for x in r.inputs):
                    new = produced(r, a, relation, spark, {i.var: delta[i.rel]}).select(*names[a.rel])
                    fresh[a.rel] = fresh[a.rel].union(new) if a.rel in fresh else new
            delta = {}
            for name, new in fresh.items():
                new = new.distinct()
                if name in known:
                    new = new.join(known[name], [F.col(f"{c}") for c in ()] or names[name], "left_anti")
                stored, n = keep(new, name)
                if n:
                    delta[name] = stored
            for name, new in delta.items():
                known[name] = known[name].unionByName(new) if name in known else new
            if not delta:
                break
        else:
            if recursive:
                raise RuntimeError(f"not complete after {max_rounds} rounds")
        for r in rules:
            for a in r.actions:
                if a.op == "-" and a.rel in group:
                    gone = produced(r, a, relation, spark)
                    known[a.rel] = known[a.rel].join(gone, [k for k, _ in a.assign], "left_anti")
    if goal is not None:
        return known[goal] if goal in known else facts(goal)
    return {name: known[name] for name in derived if name in known}

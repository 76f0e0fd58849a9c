"""Rules, modules and the schemas of the stored relations."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import types as T

#: Relation that a rule without inputs depends on, so that it owns an arc too.
TRUE_PLACE = "true"


@dataclass(frozen=True)
class Range:
    """A variable ranges over a relation, or (``negative``) over none of its tuples that satisfy ``on``.

    ``binding='bound'`` marks a variable that is not used outside the condition.
    """

    rel: str
    var: str
    negative: bool = False
    binding: str = "free"
    on: str | None = None


@dataclass(frozen=True)
class Action:
    """Insert (``+``) or delete (``-``) a tuple of a derived relation; values are SQL expressions."""

    op: str
    rel: str
    assign: tuple[tuple[str, str], ...]


@dataclass(frozen=True)
class Rule:
    name: str
    inputs: tuple[Range, ...]
    actions: tuple[Action, ...]
    where: str | None = None


@dataclass(frozen=True)
class Module:
    name: str
    target: str
    attributes: tuple[str, ...] = ()
    rules: tuple[Rule, ...] = field(default=())


INPUT = T.StructType([T.StructField(n, T.StringType()) for n in ("rel", "var", "polarity", "binding", "on")])
ACTION = T.StructType([T.StructField("op", T.StringType()), T.StructField("rel", T.StringType()), T.StructField("assign", T.MapType(T.StringType(), T.StringType()))])
PLACE = "place_id long, name string, kind string, module string"
TRANSITION = T.StructType([T.StructField("trans_id", T.LongType()), *(T.StructField(n, T.StringType()) for n in ("module", "rule_name", "inscription")), T.StructField("inputs", T.ArrayType(INPUT)), T.StructField("actions", T.ArrayType(ACTION))])
ARC = "preplace long, trans long, postplace long, kind string, op string, free_vars array<string>, binding string"
RELEVANT = "preplace long, trans long, postplace long, generation int"
LOG = "method string, generation int, delta_rows long, z_rows long, new_rows long, buckets_read long, pages_read long, max_reads_per_page long, compares long, rehashed_rows long, resident_pages long, wall_ms long"

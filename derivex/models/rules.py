"""Weighted rules over relations, grounded to factors by joins."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

Atom = tuple[str, str]  # relation and its variables, separated by spaces


@dataclass(frozen=True)
class Rule:
    """If all of ``body`` (known relations) and ``given`` (hidden atoms) hold, then ``head`` (hidden); broken, it costs ``weight``."""

    name: str
    weight: float
    body: tuple[Atom, ...]
    head: Atom
    given: tuple[Atom, ...] = ()


def _named(atom: Atom) -> Column:
    relation, variables = atom
    return F.concat(F.lit(f"{relation}("), F.concat_ws(",", *[F.col(v).cast("string") for v in variables.split()]), F.lit(")"))


def ground(rules: list[Rule], evidence: dict[str, DataFrame], semantics: str = "product") -> DataFrame:
    """(rule, weight, known, given, head, truth) for every binding of a rule's variables.

    ``evidence``: a relation's arguments in their order, then ``truth`` in [0, 1].  Body atoms are joined on the variables they
    share, in the order they are written.  The truth of a body is the product of its atoms' (product) or the bounded sum
    max(a + b - 1, 0) (soft).
    """
    both = (lambda a, b: a * b) if semantics == "product" else (lambda a, b: F.greatest(a + b - 1, F.lit(0.0)))
    parts = []
    for rule in rules:
        rows: DataFrame | None = None
        bound: list[str] = []
        for k, (relation, variables) in enumerate(rule.body):
            names = variables.split()
            own = evidence[relation].toDF(*names, f"t{k}")
            shared = [v for v in names if v in bound]
            rows = own if rows is None else rows.join(own, shared) if shared else rows.join(own, how="cross")
            bound += [v for v in names if v not in bound]
        truth = reduce(both, [F.col(f"t{k}") for k in range(len(rule.body))])
        known = F.array_distinct(F.array(*map(_named, rule.body)))
        given = F.array(*map(_named, rule.given)) if rule.given else F.array().cast("array<string>")
        parts.append(rows.select(F.lit(rule.name).alias("rule"), F.lit(rule.weight).alias("weight"), known.alias("known"), given.alias("given"), _named(rule.head).alias("head"), truth.alias("truth"), rule.body[0][1].split()[0]))
    return reduce(DataFrame.unionByName, parts)

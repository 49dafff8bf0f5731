"""A derivation graph as three DataFrames, and the builder that a model or an instrumented process fills."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from derivex.graph.ops import OPS
from derivex.schema import OPERAND, STEP, VERTEX

ROOTS = ("Input", "Parameter")


@dataclass(frozen=True)
class Graph:
    steps: DataFrame
    operands: DataFrame
    vertices: DataFrame
    max_level: int | None = None

    def depth(self) -> int:
        """Largest level; one number comes to the driver, once."""
        return self.max_level if self.max_level is not None else self.steps.agg(F.coalesce(F.max("level"), F.lit(0))).first()[0]

    def wide(self) -> DataFrame:
        """Operand rows with their step's operator."""
        return self.operands.join(self.steps.select("graph_id", "op_id", "op", "params", "missing"), ["graph_id", "op_id"])

    def base(self) -> DataFrame:
        return self.vertices.select("graph_id", "vid", F.col("value").alias("base"))

    def with_operands(self, operands: DataFrame) -> "Graph":
        return replace(self, operands=operands)

    def inputs(self) -> DataFrame:
        return self.vertices.where("sub = 'Input'")


class GraphBuilder:
    """Collects variables, operators and edges of one graph; levels and values follow from the order of edges.

    The class of an edge is told from its ends: variable to operator is an operand, operator to variable the step's output.
    """

    def __init__(self, graph_id: str = "g") -> None:
        self.graph_id = graph_id
        self.variables: dict[int, tuple[str, str, float | None]] = {}
        self.operators: dict[int, tuple[str, list[float], str]] = {}
        self.inputs_of: dict[int, list[tuple[int, float, int]]] = {}
        self.output_of: dict[int, int] = {}
        self.edges: list[tuple[int, int, int]] = []

    def variable(self, vid: int, value: float | None = None, kind: str = "Derived", name: str | None = None) -> "GraphBuilder":
        if vid in self.variables or vid in self.operators:
            raise ValueError(f"id {vid} is taken")
        self.variables[vid] = (kind, name or f"v{vid}", value)
        return self

    def operator(self, op_id: int, op: str, params: list[float] | None = None, missing: str | None = None) -> "GraphBuilder":
        if op_id in self.variables or op_id in self.operators:
            raise ValueError(f"id {op_id} is taken")
        self.operators[op_id] = (op, list(params or []), missing or OPS[op].missing)
        self.inputs_of[op_id] = []
        return self

    def edge(self, src: int, dst: int, coef: float = 1.0, grp: int | None = None) -> "GraphBuilder":
        if src in self.variables and dst in self.operators:
            self.inputs_of[dst].append((src, coef, len(self.inputs_of[dst]) if grp is None else grp))
            self.edges.append((len(self.edges) + 1, src, dst))
        elif src in self.operators and dst in self.variables and src not in self.output_of:
            self.output_of[src] = dst
        else:
            raise ValueError(f"no edge from {src} to {dst}")
        return self

    def levels(self) -> dict[int, int]:
        """Level of every vertex, by a topological pass; raises on a cycle."""
        by_out = {out: op for op, out in self.output_of.items()}
        level = {v: 0 for v in self.variables if v not in by_out}
        waiting = {op: sum(s in by_out for s, *_ in ins) for op, ins in self.inputs_of.items()}
        users: dict[int, list[int]] = {}
        for op, ins in self.inputs_of.items():
            for s, *_ in ins:
                if s in by_out:
                    users.setdefault(s, []).append(op)
        ready = [op for op, n in waiting.items() if not n]
        while ready:
            op = ready.pop()
            out = self.output_of[op]
            level[out] = 1 + max((level[s] for s, *_ in self.inputs_of[op]), default=0)
            for user in users.get(out, []):
                waiting[user] -= 1
                if not waiting[user]:
                    ready.append(user)
        if len(level) < len(self.variables):
            raise ValueError("the graph has a cycle")
        return level

    def rows(self) -> tuple[list, list, list]:
        level = self.levels()
        out = self.output_of
        g = self.graph_id
        steps = [(g, i, op, params, out[i], level[out[i]], missing) for i, (op, params, missing) in self.operators.items()]
        place: dict[int, int] = {}
        operands = []
        for eid, src, op in self.edges:
            pos = place.get(op, 0)
            place[op] = pos + 1
            _, coef, grp = self.inputs_of[op][pos]
            operands.append((g, eid, op, out[op], src, pos, grp, float(coef), level[out[op]]))
        vertices = [(g, v, kind, name, None if value is None else float(value), level[v]) for v, (kind, name, value) in self.variables.items()]
        return steps, operands, vertices

    def build(self, spark: SparkSession) -> Graph:
        steps, operands, vertices = self.rows()
        return Graph(spark.createDataFrame(steps, STEP), spark.createDataFrame(operands, OPERAND), spark.createDataFrame(vertices, VERTEX), max((s[5] for s in steps), default=0))


def union(graphs: list[Graph]) -> Graph:
    """Several graphs in one set of tables; graph_id tells them apart."""
    from functools import reduce

    parts = [reduce(DataFrame.unionByName, (getattr(g, x) for g in graphs)) for x in ("steps", "operands", "vertices")]
    return Graph(*parts, max_level=max(g.depth() for g in graphs))

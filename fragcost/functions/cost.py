"""Polynomial cost functions of vertex copies, as Catalyst expressions and as SQL text."""

from __future__ import annotations

import itertools
import json
from dataclasses import dataclass, field

from pyspark.sql import Column
from pyspark.sql import functions as F

#: The metrics of a copy that a cost may use.
METRICS = ("d_in_local", "d_out_local", "d_in", "d_out", "r", "avg_deg")


@dataclass(frozen=True)
class PolyCost:
    """A sum of weighted monomials over copy metrics, charged only where ``active`` (an SQL condition on them) holds."""

    terms: tuple[tuple[float, tuple[tuple[str, int], ...]], ...]
    active: str = "true"

    @staticmethod
    def template(terms: list[tuple[float, dict[str, int]]], active: str = "true") -> PolyCost:
        return PolyCost(tuple((float(c), tuple(sorted(p.items()))) for c, p in terms), active)

    @staticmethod
    def expand(variables: tuple[str, ...], order: int, active: str = "true") -> PolyCost:
        """All monomials of the variables up to an order, each with weight 1: C(k + p, p) of them."""
        out = []
        for degree in range(order + 1):
            for combo in itertools.combinations_with_replacement(variables, degree):
                out.append((1.0, {v: combo.count(v) for v in set(combo)}))
        return PolyCost.template(out, active)

    @staticmethod
    def vertices() -> PolyCost:
        """One for each working copy."""
        return PolyCost.template([(1.0, {})])

    @staticmethod
    def edges() -> PolyCost:
        """One for each local in-edge."""
        return PolyCost.template([(1.0, {"d_in_local": 1})])

    def weighted(self, weights: list[float]) -> PolyCost:
        return PolyCost(tuple((float(w), p) for w, (_, p) in zip(weights, self.terms, strict=True)), self.active)

    def monomials(self, prefix: str = "") -> list[str]:
        """SQL of each monomial."""
        out = []
        for _, pows in self.terms:
            factors = [f"CAST({prefix}{v} AS DOUBLE)" for v, k in pows for _ in range(k)]
            out.append(" * ".join(factors) or "CAST(1 AS DOUBLE)")
        return out

    def to_sql(self, prefix: str = "") -> str:
        """The cost as an SQL expression that Spark and DuckDB both read."""
        body = " + ".join(f"CAST({c!r} AS DOUBLE) * {m}" for (c, _), m in zip(self.terms, self.monomials(prefix), strict=True)) or "CAST(0 AS DOUBLE)"
        return body if self.active == "true" else f"CASE WHEN {self.active} THEN {body} ELSE CAST(0 AS DOUBLE) END"

    def column(self, prefix: str = "") -> Column:
        return F.expr(self.to_sql(prefix))

    def at(self, **values: float) -> float:
        """The cost of one copy on the driver (``active`` is not looked at)."""
        total = 0.0
        for c, pows in self.terms:
            for v, k in pows:
                c *= values.get(v, 0.0) ** k
            total += c
        return total

    def delta(self, before: dict[str, float], after: dict[str, float]) -> float:
        return self.at(**after) - self.at(**before)

    def slope(self) -> tuple[str, str]:
        """(SQL of the cost of one more local in-edge, SQL of the constant part) where the cost is linear in d_in_local."""
        rise, rest = [], []
        for (c, pows), m in zip(self.terms, self.monomials(), strict=True):
            power = dict(pows).get("d_in_local", 0)
            if power > 1:
                raise ValueError("not linear in d_in_local")
            if power:
                rise.append((c, PolyCost(((1.0, tuple(p for p in pows if p[0] != "d_in_local")),)).monomials()[0]))
            else:
                rest.append((c, m))
        text = lambda parts: " + ".join(f"CAST({c!r} AS DOUBLE) * {m}" for c, m in parts) or "CAST(0 AS DOUBLE)"
        return text(rise), text(rest)

    def plus(self, other: PolyCost, weight: float = 1.0) -> PolyCost:
        if self.active != other.active:
            raise ValueError("costs with different activity can't be merged into one polynomial")
        return PolyCost(self.terms + tuple((weight * c, p) for c, p in other.terms), self.active)

    def dump(self) -> dict:
        return {"terms": [[c, dict(p)] for c, p in self.terms], "active": self.active}

    @staticmethod
    def load(data: dict) -> PolyCost:
        return PolyCost.template([(c, p) for c, p in data["terms"]], data["active"])


@dataclass(frozen=True)
class CostModel:
    """Computation and communication costs of one program; several weighted programs make a combined one."""

    name: str
    comp: PolyCost
    comm: PolyCost
    parts: tuple[tuple[CostModel, float], ...] = field(default=())

    @staticmethod
    def weighted(models: list[tuple[CostModel, float]]) -> CostModel:
        zero = PolyCost.template([])
        return CostModel("+".join(f"{w:g}*{m.name}" for m, w in models), zero, zero, tuple(models))

    def _sql(self, kind: str) -> str:
        if not self.parts:
            return getattr(self, kind).to_sql()
        return " + ".join(f"CAST({w!r} AS DOUBLE) * ({m._sql(kind)})" for m, w in self.parts)

    @property
    def comp_sql(self) -> str:
        return self._sql("comp")

    @property
    def comm_sql(self) -> str:
        return self._sql("comm")

    def dumps(self) -> str:
        return json.dumps({"name": self.name, "comp": self.comp.dump(), "comm": self.comm.dump(), "parts": [[json.loads(m.dumps()), w] for m, w in self.parts]})

    @staticmethod
    def loads(text: str) -> CostModel:
        d = json.loads(text)
        return CostModel(d["name"], PolyCost.load(d["comp"]), PolyCost.load(d["comm"]), tuple((CostModel.loads(json.dumps(m)), w) for m, w in d["parts"]))

    def save(self, spark, path: str) -> None:
        """One JSON line, through Spark's writers, so any store will do."""
        spark.createDataFrame([(self.dumps(),)], "value string").coalesce(1).write.mode("overwrite").text(path)

    @staticmethod
    def load(spark, path: str) -> CostModel:
        return CostModel.loads(spark.read.text(path).first()[0])


# Learned weights that were published for these programs; those of the triangle computation were not, and its weights were fitted here.
_CN_COMP = [(9.23e-5, {"d_in_local": 1, "d_in": 1}), (1.04e-6, {"d_in_local": 1}), (1.02e-6, {})]
_CN_COMM = [(5.57e-5, {"avg_deg": 1, "d_out": 1})]
_TC_COMP = [(4.0e-5, {"d_in_local": 1}), (2.5e-6, {"d_in_local": 1, "d_in": 1})]
_TC_COMM = [(8.42e-5, {"not_ecut": 1, "d_in": 1, "r": 1})]
_PR_COMP = [(4.88e-5, {"d_in_local": 1}), (4e-4, {})]
_PR_COMM = [(6.60e-4, {"r": 1}), (1.1e-4, {})]


def common_neighbours_model(theta: int | None = None) -> CostModel:
    """Only vertices with in-edges work; with a hub filter, only those within it."""
    active = "d_in_local > 0" if theta is None else f"d_in_local > 0 AND d_in <= {theta}"
    return CostModel("cn", PolyCost.template(_CN_COMP, active), PolyCost.template(_CN_COMM, "d_out > 0"))


def triangle_model() -> CostModel:
    return CostModel("tc", PolyCost.template(_TC_COMP), PolyCost.template(_TC_COMM))


def pagerank_model() -> CostModel:
    return CostModel("pr", PolyCost.template(_PR_COMP), PolyCost.template(_PR_COMM))


def size_model(by: str = "vertices") -> CostModel:
    return CostModel(by, PolyCost.vertices() if by == "vertices" else PolyCost.edges(), PolyCost.template([]))


PRESETS = {"cn": common_neighbours_model(), "cn300": common_neighbours_model(300), "tc": triangle_model(), "pr": pagerank_model(), "vertices": size_model("vertices"), "edges": size_model("edges")}

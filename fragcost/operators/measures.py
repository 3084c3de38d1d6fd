"""Quality and cost measures of a placement."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.cost import CostModel
from .placement import Placement


def _ids(pl: Placement) -> DataFrame:
    """All n fragment ids: an empty fragment counts too."""
    return pl.placed.sparkSession.range(pl.n).select(F.col("id").cast("int").alias("frag"))


def sizes(pl: Placement) -> DataFrame:
    """frag, v (vertex copies), e (edge copies) of all n fragments."""
    v = pl.copies.groupBy("frag").agg(F.count("*").alias("v"))
    e = pl.placed.groupBy("frag").agg(F.count("*").alias("e"))
    return _ids(pl).join(v, "frag", "left").join(e, "frag", "left").na.fill(0, ["v", "e"])


def _lam(column: str) -> Column:
    return F.coalesce(F.try_divide(F.max(column), F.avg(column)) - 1, F.lit(0.0))


def replication(pl: Placement) -> DataFrame:
    """f_v, f_e, and the replicas beyond one of vertices and edges."""
    total = pl.graph.vertices.agg(F.count("*").alias("nv")).crossJoin(pl.graph.edges.agg(F.count("*").alias("ne")))
    s = sizes(pl).agg(F.sum("v").alias("cv"), F.sum("e").alias("ce"))
    return s.crossJoin(total).select(F.try_divide("cv", "nv").alias("f_v"), F.try_divide("ce", "ne").alias("f_e"), (F.col("cv") - F.col("nv")).alias("extra_v"), (F.col("ce") - F.col("ne")).alias("extra_e"))


def balance(pl: Placement) -> DataFrame:
    """lambda_v and lambda_e: the largest fragment over the mean, less one."""
    return sizes(pl).agg(_lam("v").alias("lambda_v"), _lam("e").alias("lambda_e"))


def fragment_costs(pl: Placement, model: CostModel, metrics: dict[str, Column] | None = None) -> DataFrame:
    """frag, comp (over working copies), comm (over masters of border vertices), total, for all n fragments. ``metrics`` are further
    ones that the model uses, as expressions over the columns of copies."""
    c = pl.copies.withColumns(metrics or {}).select(
        "frag",
        F.when(F.col("role") != "dummy", F.expr(model.comp_sql)).otherwise(0.0).alias("comp"),
        F.when(F.col("is_master") & F.col("is_border"), F.expr(model.comm_sql)).otherwise(0.0).alias("comm"),
    )
    per = c.groupBy("frag").agg(F.sum("comp").alias("comp"), F.sum("comm").alias("comm"))
    return _ids(pl).join(per, "frag", "left").na.fill(0.0, ["comp", "comm"]).withColumn("total", F.col("comp") + F.col("comm"))


def cost_vector(pl: Placement, model: CostModel) -> tuple[list[float], list[float]]:
    """(comp, comm) by fragment on the driver: n numbers each."""
    rows = {r.frag: r for r in fragment_costs(pl, model).collect()}
    return [rows[i].comp for i in range(pl.n)], [rows[i].comm for i in range(pl.n)]


def parallel_cost(pl: Placement, model: CostModel) -> DataFrame:
    """max_comp, max_total, and the cost balances lambda_comp and lambda_cost."""
    return fragment_costs(pl, model).agg(F.max("comp").alias("max_comp"), F.max("total").alias("max_total"), _lam("comp").alias("lambda_comp"), _lam("total").alias("lambda_cost"))


def within_budget(pl: Placement, model: CostModel, budget: float) -> DataFrame:
    """The decision problem: does every fragment cost at most the budget?"""
    return fragment_costs(pl, model).agg((F.max("total") <= budget).alias("within"))


def is_balanced(pl: Placement, lam: float, by: str = "e", model: CostModel | None = None) -> DataFrame:
    """No fragment above (1 + lam) times the mean, by vertex copies (v), edge copies (e) or cost (total)."""
    rows = sizes(pl) if by in ("v", "e") else fragment_costs(pl, model)
    return rows.withColumn("m", F.avg(by).over(Window.partitionBy())).agg(F.bool_and(F.col(by) <= (1 + lam) * F.col("m") + 1e-12).alias("balanced"))


def pair_work(pl: Placement) -> DataFrame:
    """frag, pairs: d(d-1)/2 over the local in-degrees of working copies."""
    per = pl.copies.where("role <> 'dummy'").groupBy("frag").agg(F.sum(F.expr("d_in_local * (d_in_local - 1) div 2")).alias("pairs"))
    return _ids(pl).join(per, "frag", "left").na.fill(0, ["pairs"])


def rank_agreement(a: DataFrame, b: DataFrame, column_a: str, column_b: str) -> DataFrame:
    """Spearman correlation over fragments of two measures (modelled against measured cost)."""
    j = a.select("frag", F.col(column_a).alias("x")).join(b.select("frag", F.col(column_b).alias("y")), "frag")
    w = lambda c: Window.partitionBy().orderBy(c)
    return j.select((F.rank().over(w("x"))).alias("rx"), (F.rank().over(w("y"))).alias("ry")).agg(F.corr("rx", "ry").alias("spearman"))


def report(pl: Placement, model: CostModel) -> DataFrame:
    """One row: f_v, f_e, lambda_e, lambda_v, lambda_comp, lambda_cost, max_comp, max_total."""
    return replication(pl).select("f_v", "f_e").crossJoin(balance(pl)).crossJoin(parallel_cost(pl, model))


#: What follows copies_sql: the costs of every fragment.
def costs_sql(model: CostModel, n: int) -> str:
    return f"""per AS (SELECT frag, sum(CASE WHEN role <> 'dummy' THEN {model.comp_sql} ELSE 0 END) AS comp, sum(CASE WHEN is_master AND is_border THEN {model.comm_sql} ELSE 0 END) AS comm FROM copies GROUP BY frag),
costs AS (SELECT CAST(f.frag AS INT) AS frag, coalesce(comp, 0) AS comp, coalesce(comm, 0) AS comm, coalesce(comp, 0) + coalesce(comm, 0) AS total FROM (SELECT unnest(range({n})) AS frag) f LEFT JOIN per USING (frag))"""

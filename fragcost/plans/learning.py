"""Learning cost functions from logged work of vertex copies."""

from __future__ import annotations

import time

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.cost import METRICS, PolyCost
from ..lineage import cut
from ..operators.partitioners import edge_cut_hash, vertex_cut_hash
from ..operators.placement import Placement
from ..sources.graphs import PropertyGraph
from .programs import BspResult, run_common_neighbors, run_pagerank, run_triangles

UNIT = 1e-5  # milliseconds for one operation; a constant factor that the fit absorbs


def training_plan(graphs: dict[str, PropertyGraph], n: int = 8) -> list[tuple[str, Placement]]:
    """Random partitions, half edge-cuts and half vertex-cuts, in turn over the graphs."""
    return [(f"{name}/{'edge' if i % 2 == 0 else 'vertex'}", (edge_cut_hash if i % 2 == 0 else vertex_cut_hash)(g, n).cut()) for i, (name, g) in enumerate(graphs.items())]


def _run(program: str, pl: Placement, theta: int | None = None) -> BspResult:
    return {"cn": lambda: run_common_neighbors(pl, theta), "tc": lambda: run_triangles(pl), "pr": lambda: run_pagerank(pl, iters=1)}[program]()


def collect(program: str, runs: list[tuple[str, Placement]], theta: int | None = None) -> DataFrame:
    """graph_id, vid, frag, kind (comp, comm), the metrics and t of one run of the program on each placement.

    comp: copies that did work; t is a count of operations that the running program logged, not a clock: rows read, and pairs or wedges made of them.
    comm: masters of border vertices; ids or values in the message table of the run, by the master that they went to or came from (no overlap with computation is taken off).
    """
    out = None
    for name, pl in runs:
        run = _run(program, pl, theta)
        comp = pl.copies.where("role <> 'dummy'").join(run.work.select("frag", "vid", F.col("ops").alias("t")), ["frag", "vid"])
        comm = pl.copies.where("is_master and is_border").join(run.sent.withColumnRenamed("ids", "t"), "vid")
        for kind, rows in (("comp", comp), ("comm", comm)):
            got = rows.where("t > 0").select(F.lit(name).alias("graph_id"), "vid", "frag", F.lit(kind).alias("kind"), *METRICS, "not_ecut", (F.col("t") * UNIT).cast("double").alias("t"))
            out = got if out is None else out.unionByName(got)
    return out


def collect_comp(program: str, runs: list[tuple[str, Placement]], theta: int | None = None) -> DataFrame:
    return collect(program, runs, theta).where("kind = 'comp'")


def collect_comm(program: str, runs: list[tuple[str, Placement]], theta: int | None = None) -> DataFrame:
    return collect(program, runs, theta).where("kind = 'comm'")


def without_overlap(samples: DataFrame, overlap: str) -> DataFrame:
    """Asynchronous runs: communication that computation hides is taken off, and hidden samples go."""
    return samples.withColumn("t", F.greatest(F.lit(0.0), F.col("t") - F.col(overlap))).where("t > 0")


def split(samples: DataFrame, size: int = 100_000, train: float = 0.8, seed: int = 42) -> tuple[DataFrame, DataFrame]:
    """About ``size`` samples by the hash of their keys, cut in two the same way: stable under any partitioning."""
    total = samples.count()
    slot = F.pmod(F.xxhash64("graph_id", "vid", "frag", F.lit(seed)), F.lit(1_000_000))
    most = int(min(1.0, size / max(total, 1)) * 1_000_000)
    part = F.pmod(F.xxhash64("graph_id", "vid", "frag", F.lit(seed + 1)), F.lit(1000))
    few = samples.where(slot < most)
    return few.where(part < int(train * 1000)), few.where(part >= int(train * 1000))


def _ratios(samples: DataFrame, cost: PolyCost) -> tuple[DataFrame, int]:
    """Every monomial over t: a relative squared error is then an ordinary one with target 1."""
    cols = [(F.expr(m) / F.col("t")).alias(f"z{i}") for i, m in enumerate(cost.monomials())]
    return samples.where("t > 0").select(*cols), len(cols)


def gram(samples: DataFrame, cost: PolyCost) -> tuple[np.ndarray, np.ndarray, int]:
    """Second moments and sums of the ratios, in one aggregate pass."""
    z, k = _ratios(samples, cost)
    cells = [F.sum(F.col(f"z{i}") * F.col(f"z{j}")).alias(f"g{i}_{j}") for i in range(k) for j in range(i, k)]
    r = z.agg(F.count("*").alias("n"), *[F.sum(f"z{i}").alias(f"s{i}") for i in range(k)], *cells).first()
    g = np.zeros((k, k))
    for i in range(k):
        for j in range(i, k):
            g[i, j] = g[j, i] = r[f"g{i}_{j}"] or 0.0
    return g, np.array([r[f"s{i}"] or 0.0 for i in range(k)]), int(r.n)


def _descend(g: np.ndarray, s: np.ndarray, n: int, l1: float, nonneg: bool, rounds: int = 5000) -> np.ndarray:
    """Minimum of mean((w.z - 1)^2) + l1 * sum |w| on scaled columns: the normal equations, and from their solution coordinate descent where weights are penalised or kept from being negative."""
    if not n:
        return np.zeros(len(s))
    scale = np.sqrt(np.maximum(np.diag(g) / n, 1e-300))
    a, b = g / n / np.outer(scale, scale), s / n / scale
    w, lam = np.linalg.lstsq(a, b, rcond=1e-10)[0], l1 / scale / 2
    if not l1 and (not nonneg or w.min() >= 0):
        return w / scale
    w = np.maximum(w, 0.0) if nonneg else w
    for _ in range(rounds):
        old = w.copy()
        for i in range(len(w)):
            if a[i, i] <= 0:
                continue
            rho = b[i] - a[i] @ w + a[i, i] * w[i]
            w[i] = np.sign(rho) * max(abs(rho) - lam[i], 0.0) / a[i, i]
            if nonneg:
                w[i] = max(w[i], 0.0)
        if np.abs(w - old).max() < 1e-12:
            break
    return w / scale


def fit_lasso(samples: DataFrame, cost: PolyCost, l1: float = 0.0, nonneg: bool = False) -> PolyCost:
    """Exact minimum: only the moments reach the driver."""
    return cost.weighted(list(_descend(*gram(samples, cost), l1, nonneg)))


def fit_sgd(samples: DataFrame, cost: PolyCost, lr: float = 0.1, epochs: int = 60, batch: int = 256, l1: float = 0.0, seed: int = 42, nonneg: bool = False) -> PolyCost:
    """Stochastic gradient descent on a bounded sample, in one task over scaled columns with decaying steps."""
    z, k = _ratios(samples, cost)

    def run(t: pa.Table) -> pa.Table:
        x = np.column_stack([t.column(f"z{i}").to_numpy() for i in range(k)])
        x = x[np.lexsort(x.T)]
        scale = np.abs(x).mean(0) + 1e-300
        x = x / scale
        _, r = np.linalg.qr(np.vstack([x / np.sqrt(len(x)), 1e-6 * np.eye(k)]))
        inv = np.linalg.inv(r)  # whitened columns, so that one step size suits all
        y = x @ inv
        rng, v, seen = np.random.default_rng(seed), np.zeros(k), 0
        mean = np.zeros(k)
        for e in range(epochs):
            order = rng.permutation(len(y))
            for lo in range(0, len(y), batch):
                part = y[order[lo: lo + batch]]
                grad = 2 * part.T @ (part @ v - 1) / len(part) + l1 * (inv / scale[:, None]).T @ np.sign((inv @ v) / scale)
                v = v - lr / (1 + 0.05 * e) * grad
                if e >= epochs // 2:
                    mean += v
                    seen += 1
        w = inv @ (mean / max(seen, 1)) / scale
        return pa.table({"w": pa.array(np.maximum(w, 0) if nonneg else w), "i": pa.array(np.arange(k), pa.int32())})

    rows = z.groupBy(F.lit(0).alias("all")).applyInArrow(run, "w double, i int").collect()
    return cost.weighted([r.w for r in sorted(rows, key=lambda r: r.i)])


def fit_ml(samples: DataFrame, cost: PolyCost, l1: float = 0.0) -> PolyCost:
    """The same by the library's linear regression without an intercept."""
    from pyspark.ml.feature import VectorAssembler
    from pyspark.ml.regression import LinearRegression

    z, k = _ratios(samples, cost)
    rows = VectorAssembler(inputCols=[f"z{i}" for i in range(k)], outputCol="features").transform(z).withColumn("label", F.lit(1.0))
    model = LinearRegression(fitIntercept=False, elasticNetParam=1.0, regParam=l1 / 2, maxIter=200, standardization=True).fit(rows)
    return cost.weighted(list(model.coefficients.toArray()))


def select_features(samples: DataFrame, cost: PolyCost, path: tuple[float, ...] = (1.0, 0.1, 1e-2, 1e-3, 1e-4, 0.0), keep: int = 4) -> PolyCost:
    """Terms that survive the strongest penalty leaving at least ``keep`` of them, refitted without penalty. The penalty acts on scaled weights."""
    g, s, n = gram(samples, cost)
    scale = np.sqrt(np.maximum(np.diag(g) / max(n, 1), 1e-300))
    for l1 in path:
        w = _descend(g / np.outer(scale, scale), s / scale, n, l1, False)
        alive = np.argsort(-np.abs(w))[: (np.abs(w) > 1e-9).sum()]
        if len(alive) >= keep or l1 == path[-1]:
            alive = np.sort(alive[:keep] if len(alive) > keep else alive)
            break
    small = PolyCost(tuple(cost.terms[i] for i in alive), cost.active)
    return fit_lasso(samples, small)


def predictions(samples: DataFrame, cost: PolyCost) -> DataFrame:
    return samples.withColumn("pred", F.expr(PolyCost(cost.terms).to_sql()))


def msre(samples: DataFrame, cost: PolyCost) -> DataFrame:
    """Mean squared relative error, without the penalty."""
    return predictions(samples, cost).agg(F.avg(F.pow((F.col("pred") - F.col("t")) / F.col("t"), 2)).alias("msre"), F.count("*").alias("n"))


def loss(samples: DataFrame, cost: PolyCost, l1: float) -> float:
    return (msre(samples, cost).first().msre or 0.0) + l1 * sum(abs(c) for c, _ in cost.terms)


def explain(samples: DataFrame, cost: PolyCost) -> DataFrame:
    """term, share: the part of the predicted cost that each term makes."""
    parts = [F.sum(F.lit(c) * F.expr(m)).alias(f"p{i}") for i, ((c, _), m) in enumerate(zip(cost.terms, cost.monomials(), strict=True))]
    row = samples.agg(*parts)
    total = sum((F.col(f"p{i}") for i in range(len(parts))), F.lit(0.0))
    names = ["*".join(f"{v}^{k}" for v, k in p) or "1" for _, p in cost.terms]
    return row.select(F.explode(F.array(*[F.struct(F.lit(name).alias("term"), F.try_divide(f"p{i}", total).alias("share")) for i, name in enumerate(names)])).alias("x")).select("x.*")


def learn(program: str, graphs: dict[str, PropertyGraph], kind: str = "comp", variables: tuple[str, ...] | None = None, order: int = 2, n: int = 8, method: str = "lasso", size: int = 100_000, samples: DataFrame | None = None) -> tuple[PolyCost, DataFrame]:
    """Runs, samples, fits and tests one function: the cost and a row (program, kind, msre, n_train, n_test, secs). ``samples`` of ``collect`` spare the runs."""
    samples = cut(collect(program, training_plan(graphs, n))) if samples is None else samples
    train, test = split(samples.where(F.col("kind") == kind), size)
    train = cut(train)
    fallback = {"comp": ("d_in", "d_out", "avg_deg") if program == "tc" else ("d_in_local", "d_in"), "comm": ("r",) if program == "pr" else ("d_in", "d_out", "r") if program == "tc" else ("d_in", "d_in_local", "r")}
    shape = PolyCost.expand(variables or fallback[kind], order)
    began = time.time()
    cost = {"lasso": fit_lasso, "sgd": fit_sgd, "ml": fit_ml}[method](train, shape)
    secs = time.time() - began
    row = msre(test, cost).select(F.lit(program).alias("program"), F.lit(kind).alias("kind"), "msre", F.lit(train.count()).alias("n_train"), F.col("n").alias("n_test"), F.lit(secs).alias("secs"))
    return cost, row

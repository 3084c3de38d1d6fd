"""The user's surface: DataFrames in, DataFrames out."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from .functions.cost import PRESETS, CostModel
from .lineage import ensure_checkpoint_dir
from .operators import measures as M
from .operators.partitioners import EDGE_CUTS, PARTITIONERS
from .operators.placement import Placement
from .operators.refine import Report, refine
from .plans import learning as L
from .plans import programs as P
from .sources.graphs import BUILDERS, PropertyGraph


class Session:
    """``graph`` -> ``partition`` -> ``refine`` -> ``run`` and ``report``; ``learn`` makes the model."""

    def __init__(self, spark: SparkSession):
        self.spark = spark
        ensure_checkpoint_dir(spark)

    def graph(self, name: str, sf_dir: str) -> PropertyGraph:
        return BUILDERS[name](self.spark, sf_dir).cut()

    def partition(self, graph: PropertyGraph, by: str, n: int) -> Placement:
        return PARTITIONERS[by](graph, n).cut()

    def learn(self, program: str, graphs: dict[str, PropertyGraph], **options) -> CostModel:
        comp, _ = L.learn(program, graphs, "comp", **options)
        comm, _ = L.learn(program, graphs, "comm", **options)
        return CostModel(program, comp, comm)

    def refine(self, placement: Placement, model: CostModel | str, **options) -> tuple[Placement, Report]:
        return refine(placement, PRESETS[model] if isinstance(model, str) else model, **options)

    def run(self, program: str, pl: Placement, **options) -> DataFrame:
        programs = {
            "common_neighbors": lambda: P.cn_transparent(pl, **options)[0], "triangles": lambda: P.tc_transparent(pl)[0], "pagerank": lambda: P.pagerank(pl.graph, placed=pl.placed, **options),
            "components": lambda: P.components(pl), "sssp": lambda: P.sssp(pl, **options), "bfs": lambda: P.bfs(pl, **options),
        }
        return programs[program]()

    def report(self, pl: Placement, model: CostModel | str) -> DataFrame:
        return M.report(pl, PRESETS[model] if isinstance(model, str) else model)

    def explain(self, pl: Placement) -> None:
        """Plan of the copies of a placement."""
        pl.copies.explain("formatted")

    def application_partition(self, program: str, graph: PropertyGraph, n: int, base: str = "auto", model: CostModel | None = None) -> tuple[Placement, Report]:
        """Both steps at once: a base partition, then the refiner for the program's model. ``auto`` tries a hash edge-cut and a grid vertex-cut and refines the cheaper one."""
        model = model or PRESETS[program]
        if base != "auto":
            return refine(self.partition(graph, base, n), model)
        tried = [self.partition(graph, b, n) for b in ("hash", "GH")]
        cost = [M.parallel_cost(pl, model).first().max_total for pl in tried]
        return refine(tried[cost.index(min(cost))], model)


__all__ = ["EDGE_CUTS", "Session"]

"""The choice of engine and of traversal, from counted sizes; ``explain`` prints it. Catalyst and AQE do the rest."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import functions as F

from ..graph import Batch
from ..operators.common import Run, fits
from ..operators.full import run_delta, run_full
from ..operators.pull import refine_pull
from ..operators.refine import refine

#: Above this share of edges mutated or likely touched, a restart does less than refinement on well-mixed graphs.
RESTART_SHARE = 0.1


@dataclass(frozen=True)
class Plan:
    engine: str
    traversal: str
    reason: str

    def explain(self) -> str:
        return f"engine={self.engine} traversal={self.traversal}: {self.reason}"


def choose(run: Run, batch: Batch, share: float = RESTART_SHARE) -> Plan:
    """refine, refine_pair, refine_pull or a restart. Counts the batch, the graph, and the out-edges of its sources."""
    edges = max(1, run.graph.edges.count())
    mutated = batch.added.count() + batch.deleted.count()
    traversal = "push, broadcast frontier" if fits(8 * mutated * 8) else "push, shuffled frontier"
    if not run.program.decomposable:
        return Plan("refine_pull", "pull where a supporting input is lost", f"{run.program.combine} can't withdraw contributions")
    if mutated > share * edges:
        return Plan("delta_restart", "scan", f"{mutated} mutations are over {share:.0%} of {edges} edges")
    if run.program.uses_degree:
        sources = batch.added.select("src").union(batch.deleted.select("src")).distinct()
        resent = run.graph.edges.join(sources, "src", "left_semi").agg(F.count("*")).head()[0]
        if resent > 3 * share * edges:
            return Plan("delta_restart", "scan", f"sources of mutations resend {resent} of {edges} edges in every iteration")
    return Plan("refine" if run.program.difference else "refine_pair", traversal, f"{mutated} mutations of {edges} edges")


def update(run: Run, batch: Batch, policy: str = "auto") -> tuple[Run, Plan]:
    """The run after a batch by the chosen engine, or by the engine that ``policy`` names."""
    plan = choose(run, batch) if policy == "auto" else Plan(policy, "as asked", "named by the caller")
    engines = {
        "refine": lambda: refine(run, batch, pair=False),
        "refine_pair": lambda: refine(run, batch, pair=True),
        "refine_pull": lambda: refine_pull(run, batch, shortcut=not run.program.decomposable),
        "delta_restart": lambda: run_delta(run.graph.apply(batch), run.program, run.iterations),
        "full_restart": lambda: run_full(run.graph.apply(batch), run.program, run.iterations),
    }
    return engines[plan.engine](), plan

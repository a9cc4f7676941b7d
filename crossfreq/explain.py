"""What the engine would do with a query, as text."""

from __future__ import annotations

from crossfreq.plans.conditions import MineQuery, compile_query
from crossfreq.plans.parser import parse_query
from crossfreq.plans.strategies import STRATEGIES, enumerate_covers, equivalents, make_plan


def explain(query: MineQuery | str, strategy: str | None = None) -> str:
    """Grid, plan, calls by kind, strategies that come to the same, and the size of the plan space."""
    q = parse_query(query) if isinstance(query, str) else query
    clauses, grid = compile_query(q)
    chosen = [strategy or q.strategy] if strategy or q.strategy else STRATEGIES
    same = equivalents(grid, clauses, q.exact)
    parts = ["grid", grid.text(), f"plan space: at most {grid.plan_space_bound()}; covers: {sum(1 for _ in enumerate_covers(grid))}"]
    for s in chosen:
        plan = make_plan(grid, s, clauses, q.exact)
        parts += [f"{s}" + (f" (equivalent_to {same[s]})" if same[s] else ""), plan.text(), ", ".join(f"{k}: {v}" for k, v in plan.counts().items() if v)]
    return "\n".join(parts)

"""What a maintenance run would do, as text: algebra, rule trace, costs, retrievals, Spark plan."""

from __future__ import annotations

from contextlib import redirect_stdout
from io import StringIO

from bagview.change import Transaction
from bagview.plans import cost, ir
from bagview.plans.ir import Node
from bagview.plans.propagate import propagate


def explain(e: Node, t: Transaction, env: cost.CostEnv | None = None, physical: bool = False) -> str:
    trace: list[str] = []
    gone, new = propagate(t, e, trace=trace)
    out = [f"view     {ir.show(e)}", f"removed  {ir.show(gone)}", f"added    {ir.show(new)}", "trace:", *[f"  {x}" for x in trace]]
    out.append(f"change-steered: {cost.is_change_steered(gone, t.small)}, {cost.is_change_steered(new, t.small)}; projection- and product-free: {cost.is_linear_class(e)}")
    if env:
        out.append(f"cost: recompute {cost.t_view(e, env):.0f}, removed {cost.t_delta(gone, env):.0f}, added {cost.t_delta(new, env):.0f}, ratio {cost.cost_ratio(t, e, env):.4f}")
    low = t.lowering()
    frames = low.bags(gone, new)
    out += [f"  {x}" for x in low.trace]
    if physical:
        text = StringIO()
        with redirect_stdout(text):
            for f in frames:
                f.explain("formatted")
        out.append(text.getvalue())
    return "\n".join(out)

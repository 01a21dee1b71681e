"""Which step a round takes, by sizes alone."""

from __future__ import annotations

from dataclasses import dataclass

from ..operators.forests import BASE_M, BASE_N, LOOKUP_BYTES, LOOKUP_ROW, Rounds, counted, edge_list_round, finish_base, keyed, lookup_rounds, msf_edge_list, msf_lookup, vertices_of
from ..operators.growth import msf_growth
from ..schema import ForestResult, Graph

@dataclass(frozen=True)
class Limits:
    base_n: int = BASE_N
    base_m: int = BASE_M
    #: Bytes that may be broadcast.
    broadcast: int = LOOKUP_BYTES
    #: Blocks a side for pruning by the cycle property.
    blocks: int = 4


def plan_round(n: int, m: int, n_stored: int, first: bool, limits: Limits = Limits()) -> str:
    """'done', 'base', 'prune', 'lookup' or 'edge list'. n_stored: vertices that a lookup would have to hold."""
    if m == 0:
        return "done"
    if n <= limits.base_n and m <= limits.base_m:
        return "base"
    if first and m > 4 * limits.blocks * n:
        return "prune"
    if n_stored * LOOKUP_ROW <= limits.broadcast:
        return "lookup"
    return "edge list"


def msf_auto(g: Graph, limits: Limits = Limits()) -> ForestResult:
    """Rounds of which each takes the step that its sizes call for; the choices stand in the trace.

    Pruning comes first or never, the lookup serves all rounds from where it is taken, over the arcs that are left by then, and the base ends the run.
    """
    from ..baselines.pruning import blocks_for, filter_local

    state, n_all = Rounds(g), g.vertices.count()
    edges, m = counted(keyed(g), "edges")
    n, first, choices = n_all, True, []
    while (plan := plan_round(n, m, n, first, limits)) != "done":
        choices.append({"iteration": 0, "step": f"plan: {plan}", "n": n, "m": m})
        if plan == "base":
            state.note(n, n_all, m, step="base")
            finish_base(state, edges)
            break
        if plan == "prune":
            edges, m = counted(filter_local(edges, blocks_for(m, limits.blocks)), "edges")
        elif plan == "lookup":
            lookup_rounds(state, edges, vertices_of(edges), n_all, "broadcast", "chunked", 0.5, "auto")
            break
        else:
            edges, m, n_all = edge_list_round(state, edges, m, n_all, "hash", "auto")
            n = n_all
        first = False
    result = state.result()
    result.trace[:0] = choices
    return result


METHODS = {"auto": msf_auto, "edge list": msf_edge_list, "lookup": msf_lookup, "growth": msf_growth}


def msf(g: Graph, method: str = "auto", **options) -> ForestResult:
    return METHODS[method](g, **options)

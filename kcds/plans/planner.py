"""The stages of a run, the rules that shape them, and the choice of solver by component size."""

from __future__ import annotations

from dataclasses import dataclass, field

from kcds.operators.search import SearchOptions

#: A component with at most so many clique slots (k x t) is solved in one task.
LOCAL_SLOTS = 20_000_000

RULES = {
    "R1": "drop vertices whose core value is below the densest core's density",
    "R2": "drop edges that lie in no clique",
    "R3": "solve connected components apart",
    "R4": "orient edges by core value and id before any join",
    "R5": "search between a witness and the least upper bound",
    "R6": "keep the network between tests, change sink capacities only",
    "R7": "skip components that cannot reach the best density so far",
    "R8": "take edges as the cliques when k is 2",
    "R9": "even out partial cliques between levels",
}


@dataclass(frozen=True)
class Options:
    """Everything a run can vary; the first value named is the default."""

    enumerate: str = "expand"  # | join | ego
    order: str = "core"  # | degree | id | none
    flush: bool = False  # even out partial cliques between levels (rule R9)
    core: str = "hindex"  # | peel
    reduce: bool = True
    edge_prune: bool = True
    divide: bool = True
    components: str = "cliques"  # | lp | star | bfs
    prefilter: bool = True  # cheap degree and common-neighbour tests before cliques exist
    schedule: str = "parallel"  # | serial
    tier: str = "auto"  # | local | bsp
    search: SearchOptions = field(default_factory=SearchOptions)


@dataclass(frozen=True)
class Stage:
    name: str
    rules: tuple[str, ...]
    note: str


def build(k: int, o: Options) -> list[Stage]:
    """The stages of a run and the rules that fired."""
    stages = [Stage("canonical edges", (), "distinct unordered pairs")]
    if o.prefilter and k > 2:
        stages.append(Stage("prefilter", (), f"degree >= {k - 1}, common neighbours >= {k - 2}"))
    if k == 2:
        stages.append(Stage("cliques", ("R8",), "edges are the cliques"))
    else:
        stages.append(Stage("cliques", (("R4",) if o.order != "none" else ()) + (("R9",) if o.flush else ()), f"{o.enumerate}, order {o.order}"))
    if o.reduce:
        stages.append(Stage("clique core", ("R1",), o.core))
    if o.edge_prune:
        stages.append(Stage("edge prune", ("R2",), "pairs of clique members"))
    if o.divide:
        stages.append(Stage("components", ("R3",), o.components))
    stages.append(Stage("search", ("R5", "R6") + (("R7",) if o.divide else ()), f"{o.search.search}, {o.search.flow}, upper bound {o.search.ub}, {o.schedule}"))
    return stages


def explain(k: int, o: Options) -> str:
    return "\n".join(f"{s.name}: {s.note}" + "".join(f"\n  {r}: {RULES[r]}" for r in s.rules) for s in build(k, o))


def choose_tier(slots: int, o: Options) -> str:
    """local for what fits one task, bsp for a giant component."""
    if o.tier != "auto":
        return o.tier
    return "local" if slots <= LOCAL_SLOTS else "bsp"

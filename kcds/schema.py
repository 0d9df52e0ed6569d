"""Column layouts of the engine's frames."""

from __future__ import annotations

EDGES = "src long, dst long"
CLIQUES = "members array<long>"
VERTEX_STATE = "v long, cdeg long, kappa long"
COMP = "v long, comp long"
#: One row per solved component: its optimum as a fraction, and how the search went.
SOLVED = "comp long, num long, den long, members array<long>, flows long, rounds long, pushes long, relabels long, seconds double, status string"

"""Which layout answers which branch, and the run-count model behind that choice."""

from __future__ import annotations

from dataclasses import dataclass

from ..functions.curves import rect_runs


@dataclass(frozen=True)
class IndexMix:
    """Layout names of the three branches."""

    left: str
    right: str
    inner: str

    @property
    def layouts(self) -> set[str]:
        return {self.left, self.right, self.inner}


#: Preferred layouts by query type: (branches 1 and 2, branch 3), best first.
PREFERENCES = {
    "VS": (("vnb", "nvb", "n_vb_z", "n_vb_h", "nv_b_z", "nv_b_h", "nbv"), ("vnb", "nvb", "nv_b_z", "nv_b_h", "n_vb_z", "n_vb_h", "nbv")),
    "VI": (("vnb", "nvb", "n_vb_z", "n_vb_h", "nv_b_z", "nv_b_h", "nbv"), ("vnb", "nv_b_z", "nv_b_h", "nvb", "n_vb_z", "n_vb_h", "nbv")),
    "RS": (("n_vb_z", "n_vb_h", "nvb", "nv_b_z", "nv_b_h", "nbv", "vnb"), ("nvb", "nv_b_z", "nv_b_h", "n_vb_z", "n_vb_h", "nbv", "vnb")),
    "RI": (("n_vb_z", "n_vb_h", "nvb", "nv_b_z", "nv_b_h", "nbv", "vnb"), ("nv_b_z", "nv_b_h", "nvb", "n_vb_z", "n_vb_h", "nbv", "vnb")),
    "V": (("vnb",), ("vnb",)),
    "I": (("nb", "nbv", "nvb", "n_vb_z", "n_vb_h", "nv_b_z", "nv_b_h", "vnb"), ("nb", "nbv", "nvb", "n_vb_z", "n_vb_h", "nv_b_z", "nv_b_h", "vnb")),
}


def preferred(kind: str, branch: int) -> tuple[str, ...]:
    """Layouts that can answer a branch, best first."""
    return PREFERENCES[kind][branch == 3]


def choose(kind: str, available: set[str] | None = None, hint: IndexMix | None = None) -> IndexMix:
    """The best mix for a query type among the layouts at hand; a hint overrides it."""
    if hint is not None:
        return hint
    have = lambda branch: next((n for n in preferred(kind, branch) if available is None or n in available), None)
    a, b = have(1), have(3)
    if a is None or b is None:
        raise ValueError(f"no layout at hand answers a {kind} query")
    return IndexMix(a, a, b)


def cheapest(kind: str, branch: int, costs: dict[str, tuple]) -> str:
    """The layout of least cost; of equal ones the preferred one."""
    order = preferred(kind, branch)
    if not costs:
        raise ValueError(f"no layout at hand answers a {kind} query")
    return min(costs, key=lambda n: (costs[n], order.index(n)))


def model_runs(layout: str, kind: str, branch: int, q: int, i: int, n: int, r: int, b: int) -> int:
    """Predicted contiguous runs: the product of the key parts' multiplicities.

    q left or right nodes, i nodes in the query span, n qualifying bounds, r values in the
    value range, b bounds a node.
    """
    values, nodes = (1 if kind[0] == "V" else r), (1 if kind[1] == "S" else i)
    if branch < 3:
        return {"vnb": values * q, "nvb": q * values, "nbv": q * n}[layout]
    return {"vnb": values, "nvb": nodes, "nbv": nodes * b}[layout]


def curve_runs(layout: str, kind: str, branch: int, q: int, i: int, n: int, r: int, bits: int = 12) -> int:
    """The same with two parts merged by a curve: exact run counts of the rectangle that they span."""
    values, nodes = (1 if kind[0] == "V" else r), (1 if kind[1] == "S" else i)
    curve = layout[-1]
    if layout.startswith("n_vb"):
        return q * len(rect_runs(0, values - 1, 0, n - 1, bits, curve)) if branch < 3 else nodes
    return len(rect_runs(0, nodes - 1, 0, values - 1, bits, curve)) if branch == 3 else q * values

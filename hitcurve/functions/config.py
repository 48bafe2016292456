"""Parameters of approximate curves."""

from __future__ import annotations

import math
import warnings
from dataclasses import dataclass

PRACTICAL_SCALE = 0.4  # columns for each (p / eps)**2 in practical mode, rounded up to a power of two
LEAST_COLUMNS, MOST_COLUMNS = 256, 1 << 20
SEVERAL_COPIES_BELOW = 0.1  # practical mode takes the median of three copies for smaller eps


def alpha(p: int, eps: float) -> float:
    """Accuracy of the distinct counts for p points and error eps."""
    check(p=p, eps=eps)
    return eps / (2 * p)


def copies(m: int, mode: str = "practical", scale: float = 1.0, eps: float = 0.1) -> int:
    """Odd number of independent copies: of order log(1/delta) with delta = m**-3 in theory mode; 1 or, for small eps, 3 in practice."""
    if mode == "practical":
        return 3 if eps < SEVERAL_COPIES_BELOW else 1
    if mode != "theory":
        raise ValueError(f"unknown mode {mode}")
    return max(1, math.ceil(scale * 3 * math.log(max(m, 2)))) | 1


def practical_columns(p: int, eps: float) -> int:
    """Columns of the matrix in practical mode, of order (p / eps)**2; says so when that is more than MOST_COLUMNS."""
    wanted = PRACTICAL_SCALE * (p / eps) ** 2
    if wanted > MOST_COLUMNS:
        warnings.warn(f"eps = {eps} at {p} points asks for {wanted:.3g} columns; {MOST_COLUMNS} are taken, so the error may exceed eps", stacklevel=3)
    return min(MOST_COLUMNS, max(LEAST_COLUMNS, 1 << math.ceil(math.log2(wanted))))


def rows_for(n: int) -> int:
    """Rows of the matrix: log2 of the number of blocks, and two."""
    return math.ceil(math.log2(max(n, 2))) + 2


def check(p: int | None = None, eps: float | None = None, w: int | None = None) -> None:
    if p is not None and p < 1:
        raise ValueError("p must be at least 1")
    if w is not None and w < 1:
        raise ValueError("w must be at least 1")
    if eps is not None and not eps > 0:
        raise ValueError("eps must be positive")


def even_width(n: int, p: int) -> int:
    """Least even width whose p points reach n; halves of it are whole."""
    return 2 * math.ceil(max(n, 1) / (2 * p))


@dataclass(frozen=True)
class CurveConfig:
    """p points w apart, internal points if doubled, and the matrix of the distinct counts.

    With doubled points w is made even, so that inner points lie on every point and
    half-way between; with beyond, a last point p + 1 follows.
    """

    p: int
    w: int
    eps: float = 0.1
    columns: int = 4096
    rows: int = 32
    copies: int = 1
    seed: int = 1
    degree: int = 4
    double_points: bool = True
    one_sided: float = 0.0
    clip_to: int | None = None
    monotone: bool = False
    readout: str = "coverage"
    beyond: bool = False

    def __post_init__(self) -> None:
        check(self.p, self.eps, self.w)
        if self.copies % 2 == 0:
            raise ValueError("the number of copies must be odd")
        if self.double_points and self.w % 2:
            object.__setattr__(self, "w", self.w + 1)

    @property
    def points(self) -> int:
        return self.p + self.beyond

    @property
    def inner_w(self) -> int:
        return self.w // 2 if self.double_points else self.w

    @property
    def inner_p(self) -> int:
        return self.points * (2 if self.double_points else 1)


def derive(p: int, n: int, m: int, eps: float = 0.1, mode: str = "practical", **more) -> CurveConfig:
    """Width and rows from n, columns and copies from eps and m.

    practical: columns and copies grow with p / eps by the constants above. theory: accuracy
    alpha for twice the points, 1/alpha**2 columns with a hash function each,
    independent of degree log(1/alpha), log(m) copies, one-sided and monotone
    estimates, and the point p + 1.
    """
    check(p, eps)
    n = max(n, 1)
    double = more.get("double_points", True)
    base: dict = {"p": p, "w": even_width(n, p) if double else math.ceil(n / p), "eps": eps, "copies": copies(m, mode, eps=eps), "clip_to": n, "rows": rows_for(n)}
    if mode == "theory":
        a = alpha(2 * p if double else p, eps)
        base |= {"columns": math.ceil(1 / a**2), "degree": max(2, math.ceil(math.log2(1 / a))), "one_sided": a / 3, "monotone": True, "readout": "coverage_hash", "beyond": True}
    elif "columns" not in more:
        base["columns"] = practical_columns(p, eps)
    return CurveConfig(**(base | more))

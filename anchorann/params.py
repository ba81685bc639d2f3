"""Collision probabilities and the parameters that follow from them. No Spark here."""

from __future__ import annotations

import math
from dataclasses import dataclass, replace

ERROR = 1 / math.e
#: False positives allowed, as a number of objects: beta = FALSE_POSITIVES / n.
FALSE_POSITIVES = 100
FOREST_WIDTH = 4.0


def normal_cdf(x: float) -> float:
    return 0.5 * math.erfc(-x / math.sqrt(2))


def normal_pdf(x: float) -> float:
    return math.exp(-x * x / 2) / math.sqrt(2 * math.pi)


def collision_anchored(s: float, w: float) -> float:
    """Probability that an object at distance s lies within w/2 of the query on a line."""
    return 1 - 2 * normal_cdf(-w / (2 * s)) if s > 0 else 1.0


def collision_static(s: float, w: float, how: str = "closed", steps: int = 2_000) -> float:
    """Probability that two objects at distance s share a bucket of a randomly shifted grid of width w."""
    if s <= 0:
        return 1.0
    if how == "closed":
        return 1 - 2 * normal_cdf(-w / s) - 2 * s / (math.sqrt(2 * math.pi) * w) * (1 - math.exp(-w * w / (2 * s * s)))
    if how != "integral":
        raise ValueError(f"how: closed or integral, not {how}")
    f = lambda t: 2 / s * normal_pdf(t / s) * (1 - t / w)
    h = w / steps
    return h / 3 * (f(0) + f(w) + sum((4 if i % 2 else 2) * f(i * h) for i in range(1, steps)))


def collision(kind: str, s: float, w: float) -> float:
    return {"anchored": collision_anchored, "static": collision_static}[kind](s, w)


def sensitivity(kind: str, c: float, w: float, radius: float = 1.0) -> tuple[bool, float, float]:
    """Whether the family tells radius from c * radius, and both collision probabilities (scale-free)."""
    p1, p2 = (collision(kind, x / radius, w) for x in (radius, c * radius))
    return p1 > p2, p1, p2


def gap(kind: str, c: float, w: float) -> float:
    _, p1, p2 = sensitivity(kind, c, w)
    return p1 - p2


def auto_width_anchored(c: float) -> float:
    """The width with the largest gap, in closed form."""
    if c <= 1:
        raise ValueError("the ratio c must be above 1")
    return math.sqrt(8 * c * c * math.log(c) / (c * c - 1))


def auto_width_static(c: float, lo: float = 0.01, hi: float = 10.0) -> float:
    """The width with the largest gap, by golden-section search."""
    shrink = (math.sqrt(5) - 1) / 2
    while hi - lo > 1e-9:
        a, b = hi - shrink * (hi - lo), lo + shrink * (hi - lo)
        if gap("static", c, a) < gap("static", c, b):
            lo = a
        else:
            hi = b
    return (lo + hi) / 2


def collision_share(p1: float, p2: float, beta: float, delta: float) -> tuple[float, float]:
    """The share alpha of lines at which both error bounds ask for equally many lines, and eta."""
    eta = math.sqrt(math.log(2 / beta) / math.log(1 / delta))
    return (eta * p1 + p2) / (1 + eta), eta


def base_sizes(p1: float, p2: float, beta: float, delta: float, alpha: float) -> tuple[int, int]:
    """Lines needed against missed objects and against false positives, at a given share."""
    return math.ceil(math.log(1 / delta) / (2 * (p1 - alpha) ** 2)), math.ceil(math.log(2 / beta) / (2 * (alpha - p2) ** 2))


def base_size(p1: float, p2: float, beta: float, delta: float, alpha: float | None = None) -> int:
    """Number of lines: at the balanced share, or the larger of both bounds at a given one."""
    if alpha is not None:
        return max(base_sizes(p1, p2, beta, delta, alpha))
    return math.ceil((math.sqrt(math.log(2 / beta)) + math.sqrt(math.log(1 / delta))) ** 2 / (2 * (p1 - p2) ** 2))


def threshold(alpha: float, m: int) -> int:
    return math.ceil(alpha * m)


def forest_size(n: int, d: int, page: int) -> int:
    """Number of trees of the z-order forest; 4-byte words."""
    return math.ceil(math.sqrt(d * n / (page / 4)))


def scan_pages(n: int, d: int, page: int) -> int:
    """Pages of a linear scan; an object larger than a page takes whole pages."""
    per = page // (4 * d)
    return math.ceil(n / per) if per else n * math.ceil(4 * d / page)


def index_bytes(n: int, m: int, page: int, entry: float = 12) -> int:
    """Bytes of m sorted lists of n entries in whole pages."""
    return m * math.ceil(n / max(1, int(page // entry))) * page


@dataclass(frozen=True)
class Params:
    """What a search needs. kind: anchored or static; shared by all queries of a search."""

    kind: str
    n: int
    c: float
    w: float
    m: int
    l: int  # noqa: E741
    alpha: float
    beta: float
    delta: float
    r0: float = 1.0

    @classmethod
    def derive(cls, kind: str, n: int, c: float, w: float, delta: float = ERROR, beta: float | None = None, m: int | None = None, l: int | None = None, r0: float = 1.0) -> Params:  # noqa: E741
        if c <= 1:
            raise ValueError("the ratio c must be above 1")
        if not 0 < delta < 0.5:
            raise ValueError("delta must lie between 0 and 1/2")
        beta = min(0.999, FALSE_POSITIVES / max(1, n)) if beta is None else beta
        _, p1, p2 = sensitivity(kind, c, w)
        alpha, _ = collision_share(p1, p2, beta, delta)
        m = base_size(p1, p2, beta, delta) if m is None else m
        return cls(kind, n, c, w, m, threshold(alpha, m) if l is None else l, alpha, beta, delta, r0)

    @classmethod
    def anchored(cls, n: int, c: float = 2.0, w: float | None = None, **more) -> Params:
        return cls.derive("anchored", n, c, auto_width_anchored(c) if w is None else w, **more)

    @classmethod
    def static(cls, n: int, c: int = 2, w: float | None = None, **more) -> Params:
        if c != int(c) or c < 2:
            raise ValueError("pre-cut buckets need an integer ratio c of at least 2")
        return cls.derive("static", n, int(c), auto_width_static(c) if w is None else w, **more)

    def borrowed(self, other: Params) -> Params:
        """These parameters with the lines and threshold of another method (equal index size)."""
        return replace(self, m=other.m, l=other.l)

    def cap(self, k: int) -> int:
        """Number of candidates that ends a search for k objects."""
        return math.ceil(self.beta * self.n - 1e-9) + k - 1

    @property
    def success_probability(self) -> float:
        return 0.5 - self.delta

    @property
    def ratio_bound(self) -> float:
        return self.c**2

    @property
    def buffer_pages(self) -> int:
        return 2 * self.m

    def half_widths(self, levels: int = 63) -> list[float]:
        """Half the bucket's width by level."""
        return [self.w * self.r0 * self.c**j / 2 for j in range(levels)]

    def good_distances(self, levels: int = 63) -> list[float]:
        """c times the radius by level."""
        return [self.c * self.r0 * self.c**j for j in range(levels)]

    def cost_estimate(self, d: int) -> dict[str, float]:
        """Terms of a query's time and of the space."""
        return {
            "project": self.m * d,
            "locate": self.m * math.log2(max(2, self.n)),
            "count": self.l * self.n,
            "verify": self.beta * self.n * d,
            "data": self.n * d,
            "index": self.m * self.n,
        }

    def materialise_index(self, d: int, entry: float = 12) -> bool:
        """Whether stored lists are worth their space: less than half of the vectors'."""
        return self.m * entry < 0.5 * 4 * d

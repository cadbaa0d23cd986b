"""Collision probabilities and the parameters that follow from them; pure arithmetic on the driver."""

from __future__ import annotations

import math
from dataclasses import dataclass


def collision_prob(s: float, w: float = 1.0) -> float:
    """Chance that two vectors at distance s share a bucket of width w, in closed form."""
    if s <= 0:
        return 1.0
    x = w / s
    tail = 0.5 * math.erfc(x / math.sqrt(2))
    return 1 - 2 * tail - 2 / (math.sqrt(2 * math.pi) * x) * (1 - math.exp(-x * x / 2))


def collision_prob_quad(s: float, w: float = 1.0, parts: int = 4000) -> float:
    """The same by Simpson's rule over the density of the projected gap."""
    if s <= 0:
        return 1.0
    f = lambda t: 2 / (s * math.sqrt(2 * math.pi)) * math.exp(-((t / s) ** 2) / 2) * (1 - t / w)
    h = w / parts
    return h / 3 * (f(0) + f(w) + sum((4 if i % 2 else 2) * f(i * h) for i in range(1, parts)))


def sensitivity(c: float, w: float = 1.0) -> tuple[float, float]:
    """(p1, p2): collision chance at distances 1 and c."""
    return collision_prob(1, w), collision_prob(c, w)


def max_level(t: int, d: int, c: int) -> int:
    """Least E with c^E >= t*d, by integers."""
    e, r = 0, 1
    while r < max(1, t * d):
        r *= c
        e += 1
    return e


@dataclass(frozen=True)
class VoteParams:
    """Parameters of vote search over n planned objects.

    n_extra is v: besides the k answers so many false candidates are tolerated, a share
    beta of n. strict and lookahead are the least whole numbers of votes that qualify.
    """

    n: int
    c: int
    w: float
    delta: float
    n_extra: int
    beta: float
    p1: float
    p2: float
    z: float
    alpha: float
    m: int

    @property
    def strict_exact(self) -> float:
        return self.alpha * self.m

    @property
    def lookahead_exact(self) -> float:
        return collision_prob(self.c**2, self.w) / self.p1 * self.alpha * self.m

    @property
    def strict(self) -> int:
        return math.ceil(self.strict_exact)

    @property
    def lookahead(self) -> int:
        return math.ceil(self.lookahead_exact)

    def threshold(self, criterion: str) -> int:
        if criterion not in ("strict", "lookahead"):
            raise ValueError(f"criterion {criterion!r}: strict or lookahead")
        return self.strict if criterion == "strict" else self.lookahead


def derive_params(n: int, c: int, w: float = 1.0, delta: float = 0.01, v: int = 100, beta: float | None = None) -> VoteParams:
    """Base size m and vote share alpha that bound both error kinds, balanced so that their two demands on m meet."""
    if c != int(c) or c < 2:
        raise ValueError("c must be an integer of 2 or more: levels are runs of whole buckets")
    if not 0 < delta < 0.5:
        raise ValueError("delta must lie between 0 and 1/2")
    share = v / n if beta is None else beta
    if not 0 < share < 1:
        raise ValueError(f"beta = {share}: use a smaller v for {n} objects")
    p1, p2 = sensitivity(c, w)
    z = math.sqrt(math.log(2 / share) / math.log(1 / delta))
    alpha = (z * p1 + p2) / (1 + z)
    near = math.log(1 / delta) / (2 * (p1 - alpha) ** 2)
    far = math.log(2 / share) / (2 * (alpha - p2) ** 2)
    return VoteParams(n, int(c), w, delta, v if beta is None else round(beta * n), share, p1, p2, z, alpha, math.ceil(max(near, far) - 1e-9))


def planned(n: int, c: int, w: float = 1.0, delta: float = 0.01, v: int = 100) -> VoteParams:
    """Parameters for n counted objects; v falls back to a tenth of n where n is too small for it."""
    return derive_params(n, c, w, delta, v if n > 2 * v else max(1, n // 10))


def query_cost(n: int, d: int, params: VoteParams, k: int) -> float:
    """Modelled operations of one query: m hashes over d coordinates, at most n * m votes counted one by one, and the
    distances of k + v candidates. With m of order log n this is d log n + n log n."""
    return params.m * d + n * params.m + (k + params.n_extra) * d


def lookahead_error(params: VoteParams, s_over_r: float) -> float:
    """Bound on missing an object whose level is s_over_r times the current radius under the lookahead threshold."""
    gap = collision_prob(s_over_r, params.w) - params.lookahead_exact / params.m
    return math.exp(-2 * gap * gap * params.m)


def expected_votes(params: VoteParams, dist: float, r: float) -> float:
    """Expected votes of an object at that distance when buckets are those of radius r."""
    return params.m * collision_prob(dist / r, params.w)


def vote_chain(params: VoteParams) -> list[float]:
    """Expected votes at one radius of objects just at c^2, c and 1 times it."""
    return [expected_votes(params, params.c**2, 1), expected_votes(params, params.c, 1), expected_votes(params, 1, 1)]


def static_sizes(n: int, c: int, w: float = 4.0) -> tuple[int, int]:
    """(k, L) of concatenated-hash tables by the usual rule: far pairs collide once per table at most."""
    p1, p2 = sensitivity(c, w)
    return math.ceil(math.log(n) / math.log(1 / p2)), math.ceil(n ** (math.log(p1) / math.log(p2)))


def forest_size(n: int, d: int, page_bytes: int) -> int:
    """Trees of a Z-forest: the square root of dn/B, B in 4-byte words, rounded up."""
    words = page_bytes // 4
    return math.isqrt(-(-d * n // words) - 1) + 1 if d * n > words else 1


def ztree_key_length(n: int, d: int, page_bytes: int, c: int = 2, w: float = 4.0) -> int:
    return max(1, math.ceil(math.log(max(2.0, d * n / (page_bytes / 4))) / math.log(1 / collision_prob(c, w))))


def page_bytes_for(d: int) -> int:
    """The page size used for each dimensionality of the synthetic sets."""
    return 4096 if d <= 300 else 8192 if d <= 600 else 16384 if d <= 1000 else 32768

"""Parameters of searches and of the index, with range checks."""

from __future__ import annotations

from dataclasses import dataclass, replace


@dataclass(frozen=True)
class SearchParams:
    """threshold: break probability over which compounds are cut. kd, lam: normalisation of frequencies, and share of the length in it;
    kq: normalisation of query frequencies. alpha: relaxes the stop test. beta, beta_mode: which terms find candidates. gamma: weight of the
    others in the bound. k: documents wanted. ties: `total` (the answer is that of brute force) or `first` (non-strict stop test).
    df_policy: `hybrid` picks terms by estimates and then counts those picked in the signature file, `estimate` uses estimates alone, `signature`
    counts all terms first. tf_mode: `substring` of the run-on body, or `token` of the spaced view, for indexes that have it. len_corr: weight of
    the length component. strategy: how documents are opened, `growth` times as many of a ranking in each round."""

    threshold: float = 0.05
    kd: float = 0.5
    lam: float = 0.2
    kq: float = 0.0
    alpha: float = 1.0
    beta: float = 1.0
    gamma: float = 1.0
    k: int = 20
    ties: str = "total"
    tf_mode: str = "substring"
    df_policy: str = "hybrid"
    df_form: str = "factored"
    df_scale: str = "count"
    beta_mode: str = "keep"
    len_corr: float = 0.0
    strategy: str = "rounds"
    growth: int = 8

    def __post_init__(self):
        for name in ("lam", "alpha", "beta", "gamma"):
            if not 0 <= getattr(self, name) <= 1:
                raise ValueError(f"{name} must lie in [0, 1]")
        if self.kd < 0 or self.kq < 0 or self.k < 0 or self.len_corr < 0:
            raise ValueError("kd, kq, k and len_corr must not be negative")
        if self.growth < 2:
            raise ValueError("growth must be 2 or more: each round has to reach further than the one before")
        for name, known in (("ties", ("total", "first")), ("tf_mode", ("substring", "token")), ("df_policy", ("hybrid", "estimate", "signature")), ("df_form", ("direct", "factored")), ("df_scale", ("count", "printed", "poisson")), ("beta_mode", ("keep", "printed", "discard")), ("strategy", ("two_shot", "rounds", "exhaustive"))):
            if getattr(self, name) not in known:
                raise ValueError(f"{name} must be one of {known}")

    def but(self, **changes) -> SearchParams:
        return replace(self, **changes)


BASELINE = SearchParams()
RELAXED = BASELINE.but(alpha=0.5)
SELECTED = BASELINE.but(beta=0.5, gamma=0.1)
COMBINED = BASELINE.but(alpha=0.5, beta=0.5, gamma=0.1)

#: Shares of the bits of singles and pairs that the classes own; classes not named share the last.
SINGLE_SHARES = (("V", 16), ("C", 32), ("A", 8), ("", 8))
PAIR_SHARES = (("VV", 160), ("VC", 272), ("CV", 272), ("CC", 192), ("", 64))


@dataclass(frozen=True)
class SignatureLayout:
    """Widths of the signature's parts, and how features are placed in their class's bits."""

    single_bits: int = 64
    pair_bits: int = 960
    trigram_bits: int = 0
    placement: str = "hash"

    @property
    def bits(self) -> int:
        return self.single_bits + self.pair_bits + self.trigram_bits

    def ranges(self) -> dict[str, tuple[int, int]]:
        """(first bit, width) of each class code; '1' and '2' stand for the other singles and pairs, '3' for all trigrams."""
        out, first = {}, 0
        for shares, total, rest in ((SINGLE_SHARES, self.single_bits, "1"), (PAIR_SHARES, self.pair_bits, "2")):
            scale, left = sum(n for _, n in shares), total
            for code, n in shares:
                width = left if not code else max(1, total * n // scale)
                out[code or rest] = (first, max(1, width))
                first, left = first + width, left - width
        if self.trigram_bits:
            out["3"] = (first, self.trigram_bits)
        return out


DEFAULT_LAYOUT = SignatureLayout()

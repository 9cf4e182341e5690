"""What a sketch is, how it is compressed, and which combinations make sense."""

from __future__ import annotations

from dataclasses import dataclass

KINDS = ("cm", "cu", "count", "minmax")
METHODS = ("dp", "ic", "sum_fold", "max_fold")
_ALLOWED = {"dp": {"cm", "cu"}, "ic": set(KINDS), "sum_fold": {"cm", "cu", "count"}, "max_fold": {"cm", "cu"}}


@dataclass(frozen=True)
class SketchSpec:
    """One array of `width` counters addressed by d hashes; with layout rows, hash i has its own slice of it."""

    kind: str = "cm"
    width: int = 1 << 14
    d: int = 3
    seed: int = 0
    hash: str = "portable"
    layout: str = "shared"
    counter_bits: int = 32

    def __post_init__(self) -> None:
        if self.kind not in KINDS:
            raise ValueError(f"kind is one of {KINDS}")
        if self.width < 1 or self.d < 1:
            raise ValueError("width and d are positive")
        if self.hash not in ("portable", "native") or self.layout not in ("shared", "rows"):
            raise ValueError("hash is portable or native, layout shared or rows")
        if self.layout == "rows" and self.width % self.d:
            raise ValueError("with layout rows, d divides width")


@dataclass(frozen=True)
class CompressSpec:
    """lam counters to a group; mu bits to an indicator; at most iters rounds of the iterative method."""

    method: str = "dp"
    lam: int = 8
    mu: int = 1
    iters: int = 10
    ignore_zero: bool = False
    seed: int = 0
    init: str = "random"
    keep_best: bool = False

    def __post_init__(self) -> None:
        if self.method not in METHODS:
            raise ValueError(f"method is one of {METHODS}")
        if self.lam < 1 or not 0 <= self.mu <= 8 or self.iters < 0:
            raise ValueError("lam is positive, mu within 0 to 8, iters not negative")
        if self.method == "dp" and self.mu != 1:
            raise ValueError("the optimal assignment is for indicators of one bit")
        if self.init not in ("random", "rank"):
            raise ValueError("init is random or rank")

    def check(self, spec: SketchSpec, partial_key: bool = False) -> CompressSpec:
        """Raise where this can't compress such a sketch, or answer such queries afterwards."""
        if spec.kind not in _ALLOWED[self.method]:
            raise ValueError(f"{self.method} doesn't apply to a {spec.kind} sketch")
        if self.ignore_zero and partial_key:
            raise ValueError("partial keys meet counters that hold nothing, so zeros can't be ignored")
        if spec.layout == "rows" and (spec.width // spec.d) % self.lam:
            raise ValueError("with layout rows, lam divides a slice")
        return self


def representative(kind: str) -> str:
    """max for counters that only over-estimate, mean for signed ones, min for those that only under-estimate."""
    return {"cm": "max", "cu": "max", "count": "mean", "minmax": "min"}[kind]


def groups_of(width: int, lam: int) -> int:
    return -(-width // lam)

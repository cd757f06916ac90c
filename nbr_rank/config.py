"""Parameters of a ranking run, checked when they are made."""

from __future__ import annotations

import math
from dataclasses import dataclass, fields, replace

from pyspark.sql import SparkSession

CONF_PREFIX = "nbr_rank."


@dataclass(frozen=True)
class RankConfig:
    """alpha: stop chance; eps: relative error; p_f: failure chance; delta: least value guaranteed (None: 1/n each).

    rounding: how a fractional number of walks becomes a whole one; dangling: what a walk does at a node without
    out-neighbours; p_f_scope: p_f per pair or for all pairs of the batch; use_delta: raise the neighbour floor to
    delta where that is larger; rng: 'xxhash' (fast) or 'md5' (can be replayed in other engines).
    """

    alpha: float = 0.2
    eps: float = 0.5
    p_f: float | None = None
    delta: float | None = None
    seed: int = 7
    rounding: str = "ceil"
    dangling: str = "absorb"
    p_f_scope: str = "pair"
    use_delta: bool = False
    rng: str = "xxhash"
    c_p: float = 1.0
    c_r: float = 0.3

    def __post_init__(self):
        for name in ("alpha", "eps"):
            if not 0 < getattr(self, name) < 1:
                raise ValueError(f"{name} must be between 0 and 1, not {getattr(self, name)}")
        for name in ("p_f", "delta"):
            v = getattr(self, name)
            if v is not None and not 0 < v <= 1:
                raise ValueError(f"{name} must be above 0 and at most 1, not {v}")
        for name, allowed in (("rounding", ("ceil", "floor", "stochastic")), ("dangling", ("absorb", "restart", "error")), ("p_f_scope", ("pair", "batch")), ("rng", ("xxhash", "md5"))):
            if getattr(self, name) not in allowed:
                raise ValueError(f"{name} must be one of {allowed}, not {getattr(self, name)!r}")

    @classmethod
    def from_map(cls, values: dict) -> "RankConfig":
        """From plain values or strings; unknown names raise."""
        kinds = {f.name: f.type for f in fields(cls)}
        if unknown := set(values) - set(kinds):
            raise ValueError(f"unknown parameters {sorted(unknown)}")

        def parsed(name, v):
            if not isinstance(v, str):
                return v
            kind = kinds[name]
            return int(v) if kind == "int" else v.lower() == "true" if kind == "bool" else float(v) if kind.startswith("float") else v

        return cls(**{k: parsed(k, v) for k, v in values.items()})

    @classmethod
    def from_conf(cls, spark: SparkSession) -> "RankConfig":
        """From SET nbr_rank.<name>=<value>."""
        found = {f.name: spark.conf.get(CONF_PREFIX + f.name, None) for f in fields(cls)}
        return cls.from_map({k: v for k, v in found.items() if v is not None})

    def filled(self, n: int, pairs: int | None = None) -> "RankConfig":
        """With p_f and delta set for a graph of n nodes; a batch scope divides p_f by the number of pairs."""
        p_f = self.p_f if self.p_f is not None else 1 / max(n, 2)
        if self.p_f_scope == "batch":
            if pairs is None:
                raise ValueError("p_f_scope='batch' needs the number of pairs")
            p_f = p_f / max(pairs, 1)
        return replace(self, p_f=p_f, delta=self.delta if self.delta is not None else 1 / max(n, 2), p_f_scope="pair")

    @property
    def a(self) -> float:
        return 2 + 2 * self.eps / 3

    @property
    def lf(self) -> float:
        """Natural log of 2 / p_f; needs a filled config."""
        return math.log(2 / self.p_f)

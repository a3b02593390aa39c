"""Ranking models: how the transformations that hold for a match become its score.

A model gives a weight to each candidate and to each pair of an edge; the score of a match is their sum, the logarithm of
an unnormalised probability. Search needs no more than that: the sketch bounds what a group can weigh by its largest weight.
"""

from __future__ import annotations

import math
from dataclasses import dataclass
from typing import Protocol

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from graphmatch.functions.labels import FEATURES, W0
from graphmatch.operators.candidates import node_weight
from graphmatch.operators.paths import edge_weight


class Model(Protocol):
    """What a ranking model has to give."""

    def node(self, cands: DataFrame) -> Column:
        """The weight of a candidate, by sig (and reals, where it has them)."""

    def edge(self) -> Column:
        """The weight of a pair, by hops, named and implicit."""


@dataclass(frozen=True)
class LogLinear:
    """Weights of all transformations that hold, added up."""

    weights: dict[str, float]

    def node(self, cands: DataFrame) -> Column:
        return node_weight(cands, self.weights)

    def edge(self) -> Column:
        return edge_weight(self.weights)


@dataclass(frozen=True)
class NoisyOr:
    """Each transformation that holds is an independent reason to believe in a candidate, with a probability of its own."""

    reasons: dict[str, float]

    @classmethod
    def of_weights(cls, weights: dict[str, float] | None = None) -> NoisyOr:
        """Probabilities 1 - exp(-w)."""
        return cls({f: 1 - math.exp(-max(w, 1e-3)) for f, w in (weights or W0).items()})

    def node(self, cands: DataFrame) -> Column:
        doubt = F.lit(1.0)
        for f, b in FEATURES.items():
            if f in self.reasons and (b < 30 or b >= 50):
                doubt = doubt * F.when(F.shiftright(F.col("sig"), b).bitwiseAND(F.lit(1)) == 1, 1 - self.reasons[f]).otherwise(1.0)
        return F.round(F.log(F.greatest(1 - doubt, F.lit(1e-12))), 9)

    def edge(self) -> Column:
        out = F.lit(1e-12)
        for kind, implicit in (("hop", False), ("implicit", True)):
            for h in (1, 2, 3):
                out = F.when((F.col("implicit") == implicit) & (F.col("hops") == h), self.reasons.get(f"{kind}{h}", 1e-12)).otherwise(out)
        names = F.when(F.col("implicit"), 1.0).when(F.col("named") == 2, 1 - self.reasons.get("rel_identity", 0.0)).when(F.col("named") == 1, 1 - self.reasons.get("rel_transformed", 0.0)).otherwise(1.0)
        return F.round(F.log(1 - (1 - out) * names), 9)

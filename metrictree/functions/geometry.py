"""Levels of the tree: weights, radii and tree distances."""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np

#: Level that stands for the leaf of a center, below every ball.
LEAF = 1 << 20


@dataclass(frozen=True)
class LevelGeometry:
    """w(1) = beta * 2**ceil(log2 D), and half of it from each level to the next."""

    beta: float
    diameter: float

    @property
    def top(self) -> float:
        return self.beta * 2.0 ** math.ceil(math.log2(self.diameter)) if self.diameter > 0 else 1.0

    def w(self, level):
        return self.top * np.exp2(1.0 - np.asarray(level, float))

    def radius(self, level: int, root: bool = False) -> float:
        if level >= LEAF:
            return 0.0
        r = float(self.w(level))
        return max(r, self.diameter) if root and level == 1 else r

    def level_of(self, distance: np.ndarray) -> np.ndarray:
        """Deepest level whose ball still holds that distance (0: none). Distance 0 only occurs at the center."""
        d = np.asarray(distance, float)
        with np.errstate(divide="ignore"):
            guess = np.floor(1 + np.log2(self.top / np.where(d > 0, d, self.top)))
        # rounding of the logarithm is put right by comparing exactly
        guess = np.where(self.w(guess) < d, guess - 1, guess)
        guess = np.where(self.w(guess + 1) >= d, guess + 1, guess)
        return np.maximum(guess, 0).astype(np.int64)

    def tree_distance(self, level: int, height: int) -> float:
        """Between leaves whose lowest common ancestor is at that level: twice the weights from there to ``height``."""
        return 2 * float(self.w(level)) * (2 - 2.0 ** (level - height))

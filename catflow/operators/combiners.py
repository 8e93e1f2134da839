"""How the weights of a tuple's other members are combined into one number.

`others` gives, for every member, the combination of all but it, by running combinations from both ends (so there is no
division, and zeros are safe). Absent members (null) are neutral.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F

from catflow.functions.portable import int_power, signed_root


def larger(a: Column, b: Column) -> Column:
    """The one of larger magnitude; of equal magnitude the larger."""
    return F.when((F.abs(a) > F.abs(b)) | ((F.abs(a) == F.abs(b)) & (a >= b)), a).otherwise(b)


@dataclass(frozen=True)
class Combiner:
    name: str
    p: int = 1
    fn: Callable | None = None

    @staticmethod
    def product() -> Combiner:
        return Combiner("product")

    @staticmethod
    def sum() -> Combiner:
        return Combiner("sum")

    @staticmethod
    def power(p: int, allow_even: bool = False) -> Combiner:
        """The p-th root of the sum of p-th powers. Even p drops signs, so it must be asked for."""
        if p < 1 or (p % 2 == 0 and not allow_even):
            raise ValueError("p must be odd; even p drops signs (allow_even=True)")
        return Combiner("power", p)

    @staticmethod
    def absmax() -> Combiner:
        return Combiner("absmax")

    @staticmethod
    def custom(fn: Callable[[list[Column]], Column]) -> Combiner:
        """fn gets the columns of the members to combine."""
        return Combiner("custom", fn=fn)

    @property
    def signed(self) -> bool:
        return not (self.name == "power" and self.p % 2 == 0)

    @property
    def linear(self) -> bool:
        return self.name == "sum" or (self.name == "power" and self.p == 1)

    @property
    def neutral(self) -> float:
        return 1.0 if self.name == "product" else 0.0

    def _join(self, a: Column, b: Column) -> Column:
        return a * b if self.name == "product" else larger(a, b) if self.name == "absmax" else a + b

    def _enter(self, w: Column) -> Column:
        w = F.coalesce(w, F.lit(self.neutral))
        return int_power(w, self.p) if self.name == "power" and self.p > 1 else w

    def _leave(self, x: Column) -> Column:
        return signed_root(x, self.p) if self.name == "power" and self.p > 1 else x

    def whole(self, weights: list[Column]) -> Column:
        """The combination of all members."""
        if self.fn:
            return self.fn(weights)
        return self._leave(reduce(self._join, map(self._enter, weights)))

    def others(self, weights: list[Column]) -> list[Column]:
        """For each member the combination of the others."""
        if self.fn:
            return [self.fn(weights[:i] + weights[i + 1 :]) for i in range(len(weights))]
        own = list(map(self._enter, weights))
        k = len(own)
        left, right = [own[0]], [own[-1]]
        for i in range(1, k - 1):
            left.append(self._join(left[-1], own[i]))
            right.append(self._join(own[k - 1 - i], right[-1]))
        out = []
        for i in range(k):
            before, after = (left[i - 1] if i else None), (right[k - 2 - i] if i < k - 1 else None)
            out.append(self._leave(before if after is None else after if before is None else self._join(before, after)))
        return out

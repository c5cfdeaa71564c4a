"""Rewards of a partial rewrite: factors that each step may earn, multiplied with its likelihood and probability."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

from graphkw.params import RewriteParams


@dataclass(frozen=True)
class Reward:
    """The logarithm of one step's factor, from the open segment's length after the step and its action (``+`` or ``/``).

    ``column`` and ``value`` say the same, for tables and for plain numbers. ``needs_length`` says whether the length beyond the
    context matters, so that states of different lengths must be kept apart.
    """

    name: str
    column: Callable[[Column, Column, RewriteParams], Column]
    value: Callable[[int, str, RewriteParams], float]
    needs_length: Callable[[RewriteParams], bool] = lambda p: False


def _counted(length: int, p: RewriteParams) -> int:
    return min(length, p.N + 1) if p.reward_len == "capped" else length


#: exp(beta x length of the open segment)
LENGTH = Reward(
    "length",
    lambda length, action, p: F.lit(p.beta) * (F.least(length, F.lit(p.N + 1)) if p.reward_len == "capped" else length),
    lambda length, action, p: p.beta * _counted(length, p),
    lambda p: p.reward_len == "full",
)


def compactness(gamma: float) -> Reward:
    """exp(-gamma) for each cut: answers of fewer elements are smaller."""
    return Reward("compactness", lambda length, action, p: F.when(action == "/", F.lit(-gamma)).otherwise(F.lit(0.0)), lambda length, action, p: -gamma if action == "/" else 0.0)


def of_mode(mode: str) -> tuple[Reward, ...]:
    return () if mode == "connected_plain" else (LENGTH,)


def combined(rewards: tuple[Reward, ...], length: Column, action: Column, p: RewriteParams) -> Column:
    """The logarithm of the product."""
    total = F.lit(0.0)
    for r in rewards:
        total = total + r.column(length, action, p)
    return total

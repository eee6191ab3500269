"""One entry point: which side is built, by which method, in how many buckets, behind which filter."""

from __future__ import annotations

from dataclasses import dataclass
from fractions import Fraction

from pyspark.sql import DataFrame

from ..plans.budget import bucket_count, choose_policy, scaled_bits
from ..plans.chooser import InnerProfile, choose_method, pick_inner, profile_inner
from ..plans.context import JoinContext
from ..plans.filters import BitFilterSpec
from .joins import METHODS, measured_bytes

#: ``how`` after the sides have changed places; semi and anti joins keep tuples of the left side and do not change.
_TURNED = {"inner": "inner", "left": "right", "right": "left", "full": "full"}


@dataclass(frozen=True)
class JoinPlan:
    """``inner`` is ``left`` or ``right``; ``how`` is meant for a method, whose outer is the other side."""

    inner: str
    how: str
    method: str
    buckets: int
    policy: str
    bits: BitFilterSpec | None
    ctx: JoinContext
    profile: InnerProfile


def plan_join(left: DataFrame, right: DataFrame, on: list[str], how: str = "inner", ctx: JoinContext | None = None, memory_bytes: int | None = None, filtered: bool = True) -> JoinPlan:
    """Choose by statistics: the smaller side is the inner, its profile and the memory decide the rest.

    ``memory_bytes``: joining memory of all sites; the ratio to the inner's measured size takes the place of ``ctx.memory``.
    """
    ctx = ctx or JoinContext(slack=Fraction(11, 10))
    inner = pick_inner({"left": left, "right": right}) if how in _TURNED else "right"
    built = left if inner == "left" else right
    if memory_bytes is not None:
        size = max(1, measured_bytes(built)[1])
        ctx = ctx.but(memory=min(Fraction(1), Fraction(max(1, memory_bytes), size)).limit_denominator(10_000) or Fraction(1, 10_000))
    profile = profile_inner(built, on, ctx)
    method = choose_method(profile, ctx, filtered)
    bits = BitFilterSpec(scaled_bits(max(1, profile.rows))) if filtered else None
    return JoinPlan(inner, _TURNED[how] if inner == "left" else how, method, bucket_count(ctx.memory), choose_policy(Fraction(ctx.memory)), bits, ctx, profile)


def join(left: DataFrame, right: DataFrame, on: list[str], how: str = "inner", ctx: JoinContext | None = None, memory_bytes: int | None = None, filtered: bool = True) -> DataFrame:
    """Join as :func:`plan_join` says: the key, the left side's other columns, the right side's."""
    plan = plan_join(left, right, on, how, ctx, memory_bytes, filtered)
    inner, outer = (left, right) if plan.inner == "left" else (right, left)
    options = {"policy": plan.policy if plan.policy == "overflow" else "extra_bucket"} if plan.method == "hybrid_bucket" else {}
    ctx = plan.ctx.but(config="local") if plan.method == "sorted_merge" else plan.ctx
    out = METHODS[plan.method](inner, outer, on, plan.how, ctx, plan.bits, **options)
    rest = [c for c in left.columns if c not in on]
    return out.select(*on, *rest, *([] if how in ("semi", "anti") else [c for c in right.columns if c not in on]))

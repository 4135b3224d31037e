"""Column builders for pairs, multisets and profiles: native expressions, no Python in the rows.

A profile is an array of ints; its slot i (from 1) holds a non-increasing bound."""

from __future__ import annotations

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F


def _c(x) -> Column:
    return F.col(x) if isinstance(x, str) else x if isinstance(x, Column) else F.lit(x)


def covers(a1, b1, a2, b2) -> Column:
    """(a1, b1) is at least (a2, b2) in both parts."""
    return (_c(a1) >= _c(a2)) & (_c(b1) >= _c(b2))


def dominates(a1, b1, a2, b2) -> Column:
    """covers, and larger in one part."""
    return covers(a1, b1, a2, b2) & ((_c(a1) > _c(a2)) | (_c(b1) > _c(b2)))


def set_covers(pairs, a, b) -> Column:
    """Some member of an array of structs (alpha, beta) covers (a, b)."""
    return F.exists(_c(pairs), lambda p: (p["alpha"] >= _c(a)) & (p["beta"] >= _c(b)))


def profile_covers(profile, a, b) -> Column:
    """One slot lookup instead of a search: slot a holds b at least."""
    return F.coalesce(F.get(_c(profile), _c(a) - 1) >= _c(b), F.lit(False))


def kth_largest(values, k) -> Column:
    """k-th largest of an array, null if it has fewer."""
    return F.get(F.sort_array(_c(values), asc=False), _c(k) - 1)


def h_index(values) -> Column:
    """Largest h such that h values are h at least; 0 for none."""
    return F.coalesce(F.array_max(F.transform(F.sort_array(_c(values), asc=False), lambda x, i: F.least(x, (i + 1).cast("int")))), F.lit(0))


def reach(profile, least) -> Column:
    """How many slots hold ``least`` at minimum: the transposed slot of a profile."""
    return F.size(F.filter(_c(profile), lambda x: x >= _c(least)))


def beta_op(a, alpha_profiles) -> Column:
    """Largest b such that a neighbours' alpha profiles cover (a, b)."""
    return kth_largest(F.transform(_c(alpha_profiles), lambda p: reach(p, _c(a))), a)


def alpha_op(b, beta_profiles) -> Column:
    """Largest a such that b neighbours' beta profiles cover (a, b)."""
    return kth_largest(F.transform(_c(beta_profiles), lambda p: reach(p, _c(b))), b)


def gamma_op(a, beta_profiles) -> Column:
    """Largest b such that b neighbours' beta profiles cover (a, b)."""
    return h_index(F.transform(F.filter(_c(beta_profiles), lambda p: F.size(p) >= _c(a)), lambda p: F.get(p, _c(a) - 1)))


def transpose(profile, slots) -> Column:
    """Slot b of the other profile: the largest slot a that holds b at least (0 if none). Linear: slot a stands as often as its value lies over its successor's, the last slot first."""
    p = _c(profile)
    drops = F.zip_with(p, F.slice(F.concat(p, F.array(F.lit(0))), F.lit(2), F.size(p)), lambda x, y: F.greatest(x - y, F.lit(0)).cast("int"))
    runs = F.flatten(F.transform(drops, lambda n, i: F.array_repeat((i + 1).cast("int"), n)))
    return F.slice(F.concat(F.reverse(runs), F.array_repeat(F.lit(0), _c(slots))), F.lit(1), _c(slots))


beta_to_alpha = alpha_to_beta = transpose


def corners(profile) -> Column:
    """Non-dominated (alpha, beta) pairs of a profile: slots whose successor holds less."""
    pairs = F.transform(_c(profile), lambda x, i: F.struct((i + 1).cast("int").alias("alpha"), x.alias("beta")))
    return F.filter(pairs, lambda p: F.coalesce(F.get(_c(profile), p["alpha"]), F.lit(0)) < p["beta"])


def expand(corner_pairs) -> Column:
    """Profile of an array of corners: slot a holds the largest beta of corners at a or beyond."""
    pairs = _c(corner_pairs)
    return F.transform(F.sequence(F.lit(1), F.array_max(F.transform(pairs, lambda p: p["alpha"]))), lambda a: F.array_max(F.transform(F.filter(pairs, lambda p: p["alpha"] >= a), lambda p: p["beta"])))


def monotone(profile) -> Column:
    p = _c(profile)
    return F.forall(F.zip_with(F.slice(p, 1, F.greatest(F.size(p) - 1, F.lit(0))), F.slice(p, 2, F.greatest(F.size(p) - 1, F.lit(0))), lambda x, y: F.struct(x.alias("x"), y.alias("y"))), lambda s: s["x"] >= s["y"])


def register_sql(spark: SparkSession) -> None:
    """Session functions bc_h_index and bc_kth_largest for SQL users, from native expressions."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION bc_h_index(xs ARRAY<INT>) RETURNS INT RETURN coalesce(array_max(transform(sort_array(xs, false), (x, i) -> least(x, i + 1))), 0)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION bc_kth_largest(xs ARRAY<INT>, k INT) RETURNS INT RETURN get(sort_array(xs, false), k - 1)")

"""Column expressions over label and key sets, all inside whole-stage code generation or Catalyst's own higher-order functions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

EMPTY = "array()"


def text(a: Column | str) -> Column:
    """A set as one string: sorted and joined by commas."""
    return F.array_join(F.array_sort(F.col(a) if isinstance(a, str) else a), ",")


def tagged(labels: Column, keys: Column) -> Column:
    """Labels and keys in one set; a label and a key of the same name stay two elements."""
    return F.concat(F.transform(labels, lambda x: F.concat(F.lit("l:"), x)), F.transform(keys, lambda x: F.concat(F.lit("k:"), x)))


def _safe(a: Column) -> Column:
    return F.coalesce(a, F.array().cast("array<string>"))


def common(a: Column, b: Column) -> Column:
    return F.size(F.array_intersect(_safe(a), _safe(b)))


def dice(a: Column, b: Column) -> Column:
    """2 |a and b| / (|a| + |b|) of two sets; null counts as empty; two empty sets give 1."""
    total = F.size(_safe(a)) + F.size(_safe(b))
    return F.when(total == 0, F.lit(1.0)).otherwise(2.0 * common(a, b) / total)


def dice_of_parts(labels: Column, keys: Column, ref_labels: Column, ref_keys: Column) -> Column:
    """dice() of tagged sets without building them: overlaps of labels and of keys add up."""
    total = F.size(_safe(labels)) + F.size(_safe(keys)) + F.size(_safe(ref_labels)) + F.size(_safe(ref_keys))
    return F.when(total == 0, F.lit(1.0)).otherwise(2.0 * (common(labels, ref_labels) + common(keys, ref_keys)) / total)


def jaccard(a: Column, b: Column) -> Column:
    union = F.size(F.array_union(_safe(a), _safe(b)))
    return F.when(union == 0, F.lit(1.0)).otherwise(common(a, b) / union)


def overlap(a: Column, b: Column) -> Column:
    """|a and b| / min(|a|, |b|); an empty side gives 1 if both are empty, else 0."""
    least = F.least(F.size(_safe(a)), F.size(_safe(b)))
    return F.when(least > 0, common(a, b) / least).otherwise(F.when(F.size(_safe(a)) == F.size(_safe(b)), F.lit(1.0)).otherwise(F.lit(0.0)))


def subset(a: Column, b: Column) -> Column:
    """Is a a proper subset of b?"""
    return (F.size(a) < F.size(b)) & (F.size(F.array_except(a, b)) == 0)


def gaussian_log_density(x: Column, mean: Column, variance: Column) -> Column:
    return -0.5 * (F.ln(2 * F.lit(3.141592653589793) * variance) + F.pow(x - mean, F.lit(2.0)) / variance)


def log_sum_exp(a: Column, b: Column) -> Column:
    top = F.greatest(a, b)
    return top + F.ln(F.exp(a - top) + F.exp(b - top))

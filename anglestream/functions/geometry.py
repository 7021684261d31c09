"""Angles, safe regions, ring and sector codes and their bounds, as column expressions and for numpy alike.

The two tables: a ring is a range of the angle to a base reference, a sector a range of the angle between
projections onto the base's orthogonal complement. With a, b the angles of two vectors to the base and f the angle
between their projections, cos(angle) = cos a cos b + sin a sin b cos f. Bounds minimise or maximise that over a cell.
"""

from __future__ import annotations

import math

import numpy as np
import pyspark.sql.functions as F
from pyspark.sql import Column, SparkSession

EPS = 1e-12
#: an arc cosine near 1 is off by up to about 1.5e-8
ROUNDING = 1e-7


def cosine(dot, norm2_a, norm2_b) -> Column:
    return dot / F.sqrt(norm2_a * norm2_b)


def angle(dot, norm2_a, norm2_b) -> Column:
    return F.when(dot * dot == norm2_a * norm2_b, F.when(dot > 0, F.lit(0.0)).otherwise(F.lit(math.pi))).otherwise(F.acos(F.least(F.lit(1.0), F.greatest(F.lit(-1.0), cosine(dot, norm2_a, norm2_b)))))


def within(dot, norm2_a, norm2_b, theta: float) -> Column:
    """angle <= theta without an arc cosine."""
    return dot >= F.lit(math.cos(theta)) * F.sqrt(norm2_a * norm2_b)


def slack(reach, theta: float) -> Column:
    return F.when(reach <= theta, F.lit(theta) - reach).otherwise(F.lit(0.0))


def covers(a, slack_, usable=True) -> Column:
    return F.lit(usable) & (a <= slack_ - EPS)


def ring(a, tau: int, span: float = math.pi / 2) -> Column:
    return F.least(F.floor(a / F.lit(span / tau)), F.lit(tau - 1)).cast("int")


def sector(gamma, tau: int) -> Column:
    return F.least(F.floor(gamma / F.lit(math.pi / tau)), F.lit(tau - 1)).cast("int")


def promotion_case(a, slack_ref, slack_new) -> Column:
    """How the cone of a candidate lies to that of a reference."""
    return F.when(a >= slack_ref + slack_new, "disjoint").when(a <= slack_ref - slack_new, "inside").when(a <= slack_new - slack_ref, "encloses").otherwise("partial")


def angle_from_polar(alpha, beta, phi) -> Column:
    return F.acos(F.least(F.lit(1.0), F.greatest(F.lit(-1.0), F.cos(alpha) * F.cos(beta) + F.sin(alpha) * F.sin(beta) * F.cos(phi))))


def lower_bound(alpha, gamma, ring_, sector_, tau1: int, tau2: int, span: float = math.pi / 2) -> Column:
    """Least angle from a vector (alpha, gamma) to anything in a cell, from the ring and the sector."""
    w1, w2 = span / tau1, math.pi / tau2
    lo, hi = ring_ * F.lit(w1), (ring_ + 1) * F.lit(w1)
    g_lo, g_hi = sector_ * F.lit(w2), (sector_ + 1) * F.lit(w2)
    phi = F.greatest(F.lit(0.0), g_lo - gamma, gamma - g_hi)
    by_ring = F.greatest(F.lit(0.0), lo - alpha, alpha - hi)
    # for fixed phi the cosine in b is a sinusoid with its top at atan2(sin a cos phi, cos a); outside of the ring an edge is nearest
    top = F.atan2(F.sin(alpha) * F.cos(phi), F.cos(alpha))
    edge = F.least(angle_from_polar(alpha, lo, phi), angle_from_polar(alpha, hi, phi))
    return F.greatest(by_ring, F.when((top >= lo) & (top <= hi), angle_from_polar(alpha, top, phi)).otherwise(edge) - ROUNDING)


def upper_bound(alpha, gamma, ring_, sector_, tau1: int, tau2: int, span: float = math.pi / 2) -> Column:
    """Largest angle from a vector (alpha, gamma) to anything in a cell."""
    w1, w2 = span / tau1, math.pi / tau2
    lo, hi = ring_ * F.lit(w1), (ring_ + 1) * F.lit(w1)
    g_lo, g_hi = sector_ * F.lit(w2), (sector_ + 1) * F.lit(w2)
    phi = F.when((gamma + g_lo <= math.pi) & (gamma + g_hi >= math.pi), F.lit(math.pi)).when(gamma + g_hi < math.pi, gamma + g_hi).otherwise(2 * math.pi - gamma - g_lo)
    edge = F.greatest(angle_from_polar(alpha, lo, phi), angle_from_polar(alpha, hi, phi))
    bottom = F.atan2(F.sin(alpha) * F.cos(phi), F.cos(alpha))
    opposite = F.when(bottom > 0, bottom - math.pi).otherwise(bottom + math.pi)
    return F.least(F.lit(math.pi), F.when((opposite >= lo) & (opposite <= hi), angle_from_polar(alpha, opposite, phi)).otherwise(edge) + ROUNDING)


def np_angle_from_polar(alpha, beta, phi):
    return np.arccos(np.minimum(np.maximum(np.cos(alpha) * np.cos(beta) + np.sin(alpha) * np.sin(beta) * np.cos(phi), -1.0), 1.0))


def np_lower(alpha, gamma, ring_, sector_, tau1, tau2, span):
    w1, w2 = span / tau1, math.pi / tau2
    lo, hi, g_lo, g_hi = ring_ * w1, (ring_ + 1) * w1, sector_ * w2, (sector_ + 1) * w2
    phi = np.maximum(0, np.maximum(g_lo - gamma, gamma - g_hi))
    top = np.arctan2(np.sin(alpha) * np.cos(phi), np.cos(alpha))
    edge = np.minimum(np_angle_from_polar(alpha, lo, phi), np_angle_from_polar(alpha, hi, phi))
    return np.maximum(np.maximum(0, np.maximum(lo - alpha, alpha - hi)), np.where((top >= lo) & (top <= hi), np_angle_from_polar(alpha, top, phi), edge) - ROUNDING)


def np_upper(alpha, gamma, ring_, sector_, tau1, tau2, span):
    w1, w2 = span / tau1, math.pi / tau2
    lo, hi, g_lo, g_hi = ring_ * w1, (ring_ + 1) * w1, sector_ * w2, (sector_ + 1) * w2
    phi = np.where((gamma + g_lo <= math.pi) & (gamma + g_hi >= math.pi), math.pi, np.where(gamma + g_hi < math.pi, gamma + g_hi, 2 * math.pi - gamma - g_lo))
    edge = np.maximum(np_angle_from_polar(alpha, lo, phi), np_angle_from_polar(alpha, hi, phi))
    bottom = np.arctan2(np.sin(alpha) * np.cos(phi), np.cos(alpha))
    opposite = np.where(bottom > 0, bottom - math.pi, bottom + math.pi)
    return np.minimum(math.pi, np.where((opposite >= lo) & (opposite <= hi), np_angle_from_polar(alpha, opposite, phi), edge) + ROUNDING)


def np_printed_upper(alpha, gamma, ring_, sector_, ring_v, sector_v, tau1, tau2, theta):
    """The bound as printed: differences of bucket numbers, rings of theta / tau1. Not an upper bound; for the audit only."""
    beta = np.minimum(np.abs(ring_ - ring_v) * theta / tau1, math.pi)
    phi = np.abs(sector_ - sector_v) * math.pi / tau2
    return np.where(phi >= math.pi / 2, np_angle_from_polar(alpha, beta, phi), alpha + beta)


def recommend_tau(vectors: int, per_bucket: int = 100) -> int:
    return max(1, round(vectors / per_bucket))


def recommended_tau(vectors, per_bucket: int = 100) -> Column:
    """The same as a column."""
    return F.greatest(F.lit(1), F.round(vectors / per_bucket)).cast("long")


#: angle from (alpha, beta, phi), and the bounds over a cell, in SQL; lo, hi: ring, g_lo, g_hi: sector
_POLAR = "acos(least(1D, greatest(-1D, cos({a}) * cos({b}) + sin({a}) * sin({b}) * cos({f}))))"


def _bound_sql(upper: bool) -> str:
    lo, hi, g_lo, g_hi = "(r * span / tau1)", "((r + 1) * span / tau1)", "(s * pi() / tau2)", "((s + 1) * pi() / tau2)"
    if upper:
        phi = f"(CASE WHEN gamma + {g_lo} <= pi() AND gamma + {g_hi} >= pi() THEN pi() WHEN gamma + {g_hi} < pi() THEN gamma + {g_hi} ELSE 2 * pi() - gamma - {g_lo} END)"
    else:
        phi = f"greatest(0D, {g_lo} - gamma, gamma - {g_hi})"
    at = lambda b: _POLAR.format(a="alpha", b=b, f=phi)
    turn = f"atan2(sin(alpha) * cos({phi}), cos(alpha))"
    if upper:
        opposite = f"(CASE WHEN {turn} > 0 THEN {turn} - pi() ELSE {turn} + pi() END)"
        return f"least(pi(), CASE WHEN {opposite} BETWEEN {lo} AND {hi} THEN {at(opposite)} ELSE greatest({at(lo)}, {at(hi)}) END + {ROUNDING!r}D)"
    return f"greatest(0D, {lo} - alpha, alpha - {hi}, CASE WHEN {turn} BETWEEN {lo} AND {hi} THEN {at(turn)} ELSE least({at(lo)}, {at(hi)}) END - {ROUNDING!r}D)"


def register_all(spark: SparkSession) -> None:
    """SQL functions of the formulas, as SQL expressions (no Python at run time)."""
    cell = "alpha DOUBLE, gamma DOUBLE, r INT, s INT, tau1 INT, tau2 INT, span DOUBLE"
    for name, arguments, kind, body in (
        ("cos_angle", "dot DOUBLE, a2 DOUBLE, b2 DOUBLE", "DOUBLE", "dot / sqrt(a2 * b2)"),
        ("slack_of", "reach DOUBLE, theta DOUBLE", "DOUBLE", "CASE WHEN reach <= theta THEN theta - reach ELSE 0 END"),
        ("ring_of", "a DOUBLE, tau INT", "INT", "CAST(least(floor(a / (pi() / 2 / tau)), tau - 1) AS INT)"),
        ("sector_of", "g DOUBLE, tau INT", "INT", "CAST(least(floor(g / (pi() / tau)), tau - 1) AS INT)"),
        ("lower_bound_of", cell, "DOUBLE", _bound_sql(False)),
        ("upper_bound_of", cell, "DOUBLE", _bound_sql(True)),
    ):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({arguments}) RETURNS {kind} RETURN {body}")

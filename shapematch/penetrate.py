"""Does a line through the origin cross a box that is grown by eps on every side?"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

SLACK = 1e-9  # boxes are closed and a little larger, so that rounding loses nothing


def grow(lo, hi, eps) -> tuple[list[Column], list[Column]]:
    if eps is None:  # grown already
        return lo, hi
    pad = [eps + SLACK * F.greatest(F.lit(1.0), F.abs(a), F.abs(b)) for a, b in zip(lo, hi, strict=True)]
    return [a - p for a, p in zip(lo, pad, strict=True)], [b + p for b, p in zip(hi, pad, strict=True)]


def slab_hits(lo, hi, d, eps, t_lo=None, t_hi=None) -> Column:
    """Entering and leaving parameters of all dimensions must overlap, within [t_lo, t_hi] if given."""
    lo, hi = grow(lo, hi, eps)
    inf = float("inf")
    enter, leave = [], []
    for a, b, x in zip(lo, hi, d, strict=True):
        inside = (a <= 0) & (b >= 0)
        ta, tb = F.try_divide(a, x), F.try_divide(b, x)
        enter.append(F.when(x != 0, F.least(ta, tb)).otherwise(F.when(inside, F.lit(-inf)).otherwise(F.lit(inf))))
        leave.append(F.when(x != 0, F.greatest(ta, tb)).otherwise(F.when(inside, F.lit(inf)).otherwise(F.lit(-inf))))
    if t_lo is not None:
        enter.append(F.coalesce(t_lo, F.lit(-inf)))
    if t_hi is not None:
        leave.append(F.coalesce(t_hi, F.lit(inf)))
    return F.greatest(F.lit(-inf), *enter) <= F.least(F.lit(inf), *leave)


def sphere_screen(lo, hi, d, eps) -> Column:
    """'reject' beyond the outer ball of the grown box, 'accept' within the inner one, else 'test'."""
    lo, hi = grow(lo, hi, eps)
    mid = [(a + b) / 2 for a, b in zip(lo, hi, strict=True)]
    half = [(b - a) / 2 for a, b in zip(lo, hi, strict=True)]
    dd = sum((x * x for x in d), F.lit(0.0))
    t = F.when(dd > 0, F.try_divide(sum((m * x for m, x in zip(mid, d, strict=True)), F.lit(0.0)), dd)).otherwise(F.lit(0.0))
    gap2 = sum(((m - t * x) * (m - t * x) for m, x in zip(mid, d, strict=True)), F.lit(0.0))
    outer2 = sum((h * h for h in half), F.lit(0.0))
    inner = F.least(*half) if len(half) > 1 else half[0]
    return F.when(gap2 > outer2 * (1 + SLACK), F.lit("reject")).when(gap2 <= inner * inner, F.lit("accept")).otherwise(F.lit("test"))


def with_tests(rows: DataFrame, k: int, method: str, t_lo=None, t_hi=None) -> DataFrame:
    """Adds screen and crossed to rows with box, d1..dk and eps, in steps that keep the generated code short."""
    d = [F.col(f"d{i}") for i in range(1, k + 1)]
    lo, hi = grow([F.col(f"lo{i}") for i in range(1, k + 1)], [F.col(f"hi{i}") for i in range(1, k + 1)], F.col("eps"))
    rows = rows.withColumns({f"glo{i}": x for i, x in enumerate(lo, 1)} | {f"ghi{i}": x for i, x in enumerate(hi, 1)})
    lo, hi = [F.col(f"glo{i}") for i in range(1, k + 1)], [F.col(f"ghi{i}") for i in range(1, k + 1)]
    hit = slab_hits(lo, hi, d, None, t_lo, t_hi)
    if method == "slab":
        return rows.withColumns({"screen": F.lit("test"), "crossed": hit})
    rows = rows.withColumns({f"mid{i}": (a + b) / 2 for i, (a, b) in enumerate(zip(lo, hi, strict=True), 1)})
    mid = [F.col(f"mid{i}") for i in range(1, k + 1)]
    rows = rows.withColumn("dd", sum((x * x for x in d), F.lit(0.0))).withColumn("md", sum((m * x for m, x in zip(mid, d, strict=True)), F.lit(0.0)))
    rows = rows.withColumn("t", F.when(F.col("dd") > 0, F.try_divide(F.col("md"), F.col("dd"))).otherwise(F.lit(0.0)))
    half = [(b - a) / 2 for a, b in zip(lo, hi, strict=True)]
    rows = rows.withColumns(
        {
            "gap2": sum(((m - F.col("t") * x) * (m - F.col("t") * x) for m, x in zip(mid, d, strict=True)), F.lit(0.0)),
            "outer2": sum((h * h for h in half), F.lit(0.0)),
            "inner": F.least(*half) if k > 1 else half[0],
        }
    )
    screen = F.when(F.col("gap2") > F.col("outer2") * (1 + SLACK), F.lit("reject")).when(F.col("gap2") <= F.col("inner") * F.col("inner"), F.lit("accept")).otherwise(F.lit("test"))
    rows = rows.withColumn("screen", screen)
    return rows.withColumn("crossed", (F.col("screen") == "accept") | ((F.col("screen") == "test") & hit))


def hits_spheres(lo, hi, d, eps) -> Column:
    screen = sphere_screen(lo, hi, d, eps)
    return (screen == "accept") | ((screen == "test") & slab_hits(lo, hi, d, eps))


def box_contains_point(lo, hi, x) -> Column:
    ok = F.lit(True)
    for a, b, p in zip(lo, hi, x, strict=True):
        ok = ok & (a <= p) & (p <= b)
    return ok


def box_contains_box(lo, hi, lo2, hi2) -> Column:
    return box_contains_point(lo, hi, lo2) & box_contains_point(lo, hi, hi2)


def penetrates_bruteforce(lo, hi, d, eps, steps: int = 4001, reach: float = 10.0) -> bool:
    """Reference for tests: samples the line densely."""
    lo, hi, d = np.array(lo) - eps, np.array(hi) + eps, np.array(d, float)
    t = np.linspace(-reach, reach, steps)[:, None]
    p = t * d[None]
    return bool(((p >= lo - 1e-12) & (p <= hi + 1e-12)).all(axis=1).any())


def line_box_gap(lo, hi, d, rounds: int = 200) -> float:
    """True distance of the line t d and a box, by ternary search on a convex function."""
    lo, hi, d = (np.asarray(x, float) for x in (lo, hi, d))

    def far(t):
        p = t * d
        return float(np.linalg.norm(np.maximum(lo - p, 0) + np.maximum(p - hi, 0)))

    if not d.any():
        return far(0.0)
    r = (np.linalg.norm(lo) + np.linalg.norm(hi) + 1) / np.linalg.norm(d)
    a, b = -r, r
    for _ in range(rounds):
        x, y = a + (b - a) / 3, b - (b - a) / 3
        a, b = (a, y) if far(x) <= far(y) else (x, b)
    return far((a + b) / 2)

"""Approximate top-k: fewer or more rows, rows near the top, or some groups."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.sizing import Estimated
from ..functions.spec import SortSpec
from ..session import materialise
from .finish import exact_take
from .grouped import topk_grouped
from .sieve import Options, buckets_of, relational_cutoff, rows_of, sieve


@dataclass(frozen=True)
class Guarantee:
    """What a count has confirmed of an approximate answer: rows it has (before any is left out), and the rank that all of them are known to be within."""

    rows: int
    rank: int
    tries: int


#: Bounds that one scan proposes and the next one counts.
BOUNDS = 48


def bounded(df: DataFrame, by: SortSpec, low: int, high: int, accuracy: int = 10_000) -> tuple[DataFrame, Guarantee]:
    """df's rows (with key columns) at or before a bound such that there are at least `low` and at most `high` of them, as far as ties allow. A sketch of the leading key proposes BOUNDS
    bounds around the middle rank in one scan, one more scan counts the rows up to all of them; only where none fits (coarse sketch, ties) the bracket between two of them is
    searched in the same way. Nothing is sorted."""
    keyed = by.with_key(df)
    lead, asc = by.directions()[1]
    n, first = keyed.agg(F.count("*"), F.count(F.when(F.col("__r0") < 0, 1))).first()
    if n <= high:
        return keyed, Guarantee(n, n, 0)
    plain, best = keyed.where("__r0 = 0"), None
    upto = lambda v: (F.col("__r0") < 0) | ((F.col("__r0") == 0) & (F.col(lead) <= F.lit(v) if asc else F.col(lead) >= F.lit(v)))
    middle, slack = max(0.0, ((low + high) / 2 - first) / n), 4 * max((high - low) / n, 2 / accuracy)
    a, b = max(0.0, middle - slack), min(1.0, middle + slack)
    for tries in range(1, 9):
        shares = [a + (b - a) * i / BOUNDS for i in range(BOUNDS + 1)]
        found = plain.agg(F.percentile_approx(lead, [x if asc else 1 - x for x in shares], accuracy)).first()[0] or []
        bounds = list(dict.fromkeys(found))
        if not bounds:
            break
        got = list(keyed.agg(*[F.count(F.when(upto(v), 1)) for v in bounds]).first())
        fit = [(abs(g - (low + high) / 2), g, v) for g, v in zip(got, bounds, strict=True) if low <= g <= high]
        if fit:
            _, g, v = min(fit, key=lambda x: x[0])
            return keyed.where(upto(v)), Guarantee(g, g, tries)
        over = [(g, v) for g, v in zip(got, bounds, strict=True) if g > high]
        if over:
            g, v = min(over, key=lambda x: x[0])
            best = best if best is not None and best[1].rows <= g else (keyed.where(upto(v)), Guarantee(g, g, tries))
        place = {v: i for i, v in enumerate(found)}
        under = [place[v] for g, v in zip(got, bounds, strict=True) if g < low]
        beyond = [found.index(v) for g, v in zip(got, bounds, strict=True) if g > high]
        a, b = (shares[max(under)] if under else 0.0), (shares[min(beyond)] if beyond else 1.0)
        if b - a < 1 / n:
            break  # ties: no bound between them
    return best or (keyed, Guarantee(n, n, 8))


def topk_approx(df: DataFrame, by: SortSpec, k: int, count_tol: float = 0.0, rank_tol: float = 0.0, groups: list[str] | None = None, group_fraction: float = 1.0, bucket_error: float = 0.0, opts: Options = Options()) -> tuple[DataFrame, Guarantee]:
    """count_tol: between (1 - t) k and (1 + t) k first rows. rank_tol: k rows, all among the first (1 + r) k. With both, between (1 - t) k and (1 + t) k rows
    that are all among the first (1 + r) k. bucket_error: bucket sizes are taken to be that much larger than they are, as if they were only known approximately; what is left by the sharper cutoff may fall short of k rows,
    all of which are among the first k. groups: the k first rows of each of at least group_fraction of the groups, the most frequent ones.

    Where ties at the bound make that impossible, more rows are given; the guarantee says how many."""
    if groups:
        counts = df.groupBy(*groups).count()
        want = max(1, -(-int(counts.count() * group_fraction * 1_000_000) // 1_000_000))
        chosen = counts.orderBy(F.desc("count"), *groups).limit(want).drop("count")
        some = df.alias("l").join(chosen.alias("r"), [F.col(f"l.{g}").eqNullSafe(F.col(f"r.{g}")) for g in groups], "left_semi").select("l.*")
        return topk_grouped(some, by, k, groups), Guarantee(want, k, 1)
    if bucket_error:
        kept = materialise(sieve(df, by, k, opts.but(sizing=Estimated(opts.sizing, bucket_error))), "approx")
        last = relational_cutoff(buckets_of(kept, by), by, k).select(*by.columns()).first()
        rows = rows_of(kept).where(by.not_after(tuple(last))) if last else rows_of(kept)
        n = rows.count()
        return exact_take(rows, by, k), Guarantee(min(n, k), k, 1)
    low = max(1, round(k * (1 - count_tol)))
    high = round(k * (1 + max(count_tol, rank_tol)))
    rows, seen = bounded(df, by, k if rank_tol and not count_tol else low, high)
    out = rows.drop(*by.columns())
    if rank_tol and seen.rows > round(k * (1 + count_tol)):
        out = out.limit(round(k * (1 + count_tol)))  # any of them will do
    return out, seen

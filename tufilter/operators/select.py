"""Subsets under a word budget, without a global sort.

Scores fall into many buckets; a small table of words per bucket says in which bucket the budget ends. Units of better
buckets are taken whole; only that bucket is refined, again by buckets of its score range, until what is left is small
or all scores in it are equal; then ids decide, in buckets of a hash-free id range, and one small window ends it.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tufilter.sources.tables import materialize

BUCKETS = 4096
SMALL = 50_000  #: rows that one window may order


def _histogram(df: DataFrame, position: Column, words: str) -> list[tuple[int, int, int]]:
    """(bucket, rows, words) from the best bucket on; at most BUCKETS rows reach the driver."""
    rows = df.groupBy(position.alias("b")).agg(F.count("*").alias("n"), F.sum(words).alias("w")).collect()
    return sorted((int(r.b), int(r.n), int(r.w or 0)) for r in rows)


def can_be_taken(score: str) -> Column:
    """Null and non-finite scores and the score of rejected units are never taken."""
    s = F.col(score).cast("double")
    return F.coalesce(s.isNotNull() & ~F.isnan(s) & (F.abs(s) < float("inf")) & (s > -100.0), F.lit(False))


def select_by_budget(df: DataFrame, budget: int, score: str = "score", words: str = "words", key: str = "tu_id", policy: str = "not_exceed") -> DataFrame:
    """The best units by score (ties by smaller key) until the budget of words is filled.

    ``not_exceed`` keeps the longest prefix within the budget, ``cross`` also the unit that crosses it. Units with a null
    or non-finite score or a score of -100 are never taken; a budget larger than all words takes all others.
    """
    pool = df.filter(can_be_taken(score))
    taken, left = F.lit(False), budget
    path: list[tuple[Column, int]] = []
    current = pool
    for column, falling in ((score, True), (key, False)):
        while True:
            lo, hi, n = current.agg(F.min(column), F.max(column), F.count("*")).first()
            if n <= SMALL or lo is None or lo == hi:
                break
            share = (F.col(column) - F.lit(lo)).cast("double") / F.lit(float(hi - lo))
            place = F.least(F.floor((F.lit(1.0) - share if falling else share) * BUCKETS), F.lit(BUCKETS - 1))
            found = _histogram(current, place, words)
            used, cut = 0, None
            for b, _, w in found:
                if used + w > left:
                    cut = b
                    break
                used += w
            inside = _inside(path)
            if cut is None:
                return pool.filter(taken | inside)
            taken = taken | (inside & (place < cut))
            left -= used
            path.append((place, cut))
            current = current.filter(place == cut)
            if len(found) == 1:
                break
    order = Window.orderBy(F.desc(score), F.asc(key)).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    edge = current.select(key, score, words).withColumn("_sum", F.sum(words).over(order))
    keep = F.col("_sum") <= left if policy == "not_exceed" else F.col("_sum") - F.col(words) < left
    chosen = edge.filter(keep).select(key)
    return pool.filter(taken).unionByName(pool.filter(_inside(path)).join(F.broadcast(chosen), key, "left_semi"))


def _inside(path: list[tuple[Column, int]]) -> Column:
    inside = F.lit(True)
    for place, at in path:
        inside = inside & (place == at)
    return inside


def budget_levels(df: DataFrame, budgets: list[int], score: str = "score", words: str = "words", key: str = "tu_id") -> DataFrame:
    """(key, words, level) of the units in the largest subset; level is the place of the smallest budget (from 0, by size)
    whose subset has the unit. Each subset is found inside the next larger one, so ``df`` is read once."""
    sizes = sorted(budgets)
    own = materialize(df.filter(can_be_taken(score)).select(key, score, words), "pool")
    subsets = []
    for b in reversed(sizes):
        own = materialize(select_by_budget(own, b, score, words, key), "subset")
        subsets.append(own)
    out = None
    for level, subset in enumerate(reversed(subsets)):
        part = subset.select(key, words, F.lit(level).alias("level"))
        out = part if out is None else out.unionByName(part)
    return out.groupBy(key).agg(F.first(words).alias(words), F.min("level").alias("level"))


def select_budgets(df: DataFrame, budgets: list[int], score: str = "score", words: str = "words", key: str = "tu_id") -> DataFrame:
    """``df`` with a 0/1 column ``selected_<budget>`` for each budget; smaller subsets are inside larger ones. One join."""
    levels = budget_levels(df, budgets, score, words, key).select(key, F.col("level").alias("_level"))
    flags = {f"selected_{b}": F.coalesce((F.col("_level") <= i).cast("int"), F.lit(0)) for i, b in enumerate(sorted(budgets))}
    return df.join(levels, key, "left").withColumns(flags).drop("_level")


def budget_report(df: DataFrame, budgets: list[int], score: str = "score", words: str = "words", key: str = "tu_id") -> DataFrame:
    """(budget, units, words, shortfall): how much of each budget its subset fills."""
    levels = budget_levels(df, budgets, score, words, key)
    rows = F.explode(F.array(*[F.struct(F.lit(b).cast("bigint").alias("budget"), F.lit(i).alias("place")) for i, b in enumerate(sorted(budgets))]))
    marked = levels.select(words, "level", rows.alias("b")).filter(F.col("level") <= F.col("b.place"))
    filled = marked.groupBy("b.budget").agg(F.count("*").alias("units"), F.sum(words).cast("bigint").alias("words"))
    every = df.sparkSession.createDataFrame([(int(b),) for b in sorted(budgets)], "budget bigint")
    out = every.join(filled, "budget", "left").na.fill(0, ["units", "words"])
    return out.withColumn("shortfall", F.col("budget") - F.col("words"))

"""Mixing sources to target weights: a temperature found by bisection, drawn as block permutations. DataFrame functions only."""

from __future__ import annotations

import math
import warnings
from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from shapefuse.llm.cluster import col, cut

#: Exponents tried in each pass over the table of sources, and passes: the interval shrinks by 17 each time.
GRID, PASSES = 16, 8
#: The exponent is doubled up to this one to enclose a target of low entropy.
MOST_EXPONENT = 2.0**48
#: Relative error of a quota in doubles.
EXACT = 1e-14
#: Rows of a source that a block of its permutation has on average. A source of more than BLOCKS blocks gets no more of
#: them than the square root of its rows, so neither the blocks that are summed up nor the rows of one are ever many.
BLOCK_ROWS, BLOCKS = 128, 8192


@dataclass(frozen=True)
class Target:
    """What the temperature has to meet: the entropy of the weights as a share of the greatest possible (0 to 1), or
    the most times that a source may be repeated under the budget. One of the two."""

    entropy: float | None = None
    repeats: float | None = None


def tokens(text: str = "text") -> "F.Column":
    """Tokens of a text: its words, one at least, so that every document has a weight."""
    return F.greatest(F.lit(1), F.regexp_count(F.coalesce(col(text), F.lit("")), F.lit(r"\S+"))).cast("long")


def source_sizes(docs: DataFrame, source: str = "source", text: str = "text") -> DataFrame:
    """(source, docs, tokens) of every source; null is a source of its own."""
    return docs.groupBy(col(source).alias("source")).agg(F.count(F.lit(1)).alias("docs"), F.sum(tokens(text)).alias("tokens"))


def _entropy(share: str, a: float) -> tuple["F.Column", "F.Column"]:
    """Sums from which the entropy of weights proportional to share ** a follows."""
    w = F.pow(F.col(share), F.lit(a))
    return F.sum(w), F.sum(w * F.log(share)) * a


def solve_exponent(sizes: DataFrame, target: Target, budget: float) -> float:
    """The exponent (temperature is its inverse) by bisection on a grid, a few aggregates over the table of sources each.

    1 keeps the shares of the corpus, 0 makes sources equal. As it rises from 0 to 1 the entropy falls from its greatest
    value to that of the corpus, and the most a source is repeated falls to budget / tokens. Beyond 1 the entropy falls
    on, towards that of the largest sources alone, so an entropy below the corpus' own is met there; the largest source
    would be repeated more, so a target of repeats isn't sought there. Where no exponent meets the target, the nearest
    one is taken, with a warning.
    """
    n, most = sizes.agg(F.count(F.lit(1)), F.max("tokens")).first()
    if n < 2 or not most:
        return 1.0
    shares = sizes.select("tokens", (F.col("tokens") / most).alias("p"))  # of the largest, so that high powers don't all vanish

    def measure(points: list[float]) -> list[float]:
        columns = []
        for a in points:
            if target.entropy is not None:
                columns += _entropy("p", a)
            else:
                columns += [F.sum(F.pow("p", F.lit(a))), F.max(F.pow("p", F.lit(a)) / F.col("tokens"))]
        row = shares.agg(*[c.alias(f"c{i}") for i, c in enumerate(columns)]).first()
        out = []
        for i in range(len(points)):
            x, y = row[2 * i], row[2 * i + 1]
            out.append((math.log(x) - y / x) / math.log(n) if target.entropy is not None else budget * y / x)
        return out

    goal = target.entropy if target.entropy is not None else target.repeats
    low, high = 0.0, 1.0
    first, last = measure([low, high])
    if first <= goal:
        if first < goal - 1e-9 and target.entropy is not None:
            warnings.warn(f"no weights meet an entropy of {goal}: sources are weighted alike", stacklevel=2)
        return low
    if target.entropy is None and last >= goal:
        if last > goal:
            warnings.warn(f"the budget repeats some source {last} times at least, not {goal}", stacklevel=2)
        return high
    while last > goal and high < MOST_EXPONENT:
        points = [high * 2**k for k in range(1, GRID + 1)]
        found = measure(points)
        above = sum(v > goal for v in found)
        low, high = [high, *points][above], [*points, points[-1]][above]
        last = found[min(above, GRID - 1)]
    if last > goal:
        warnings.warn(f"no exponent meets an entropy of {goal}: the largest sources have {last}", stacklevel=2)
        return high
    for _ in range(PASSES):
        points = [low + (high - low) * k / (GRID + 1) for k in range(1, GRID + 1)]
        above = sum(v > goal for v in measure(points))  # both measures fall
        low, high = ([low, *points])[above], ([*points, high])[above]
    return (low + high) / 2


def weights(sizes: DataFrame, exponent: float, budget: float) -> DataFrame:
    """Per source: its weight, its quota of the budget in tokens, whole passes over it, and tokens beyond them."""
    most = sizes.agg(F.max("tokens")).first()[0] or 1
    scored = sizes.withColumn("_w", F.pow(F.col("tokens") / most, F.lit(exponent)))
    total = scored.agg(F.sum("_w")).first()[0] or 1.0
    # a quota that is whole but for the error of doubles is whole
    exact = F.col("weight") * budget
    quota = F.when(F.abs(exact - F.round(exact)) <= exact * EXACT, F.round(exact)).otherwise(F.floor(exact)).cast("long")
    out = scored.withColumn("weight", F.col("_w") / total).withColumn("quota", quota)
    out = out.withColumn("passes", F.expr("quota div tokens").cast("int"))
    return out.withColumn("rest", F.col("quota") - F.col("passes") * F.col("tokens")).drop("_w")


def mix_sources(docs: DataFrame, target: Target = Target(entropy=0.98), budget: int | None = None, seed: int = 5, key: str = "doc_id", source: str = "source", text: str = "text") -> DataFrame:
    """The columns of docs, with epoch and draw: each row as often as its source's weight asks for.

    ``budget`` is in tokens (that of the corpus if not given). A source gets whole passes over its documents, and of
    one more pass, in the order of a hash of seed, epoch and id, the first documents that fit: those whose tokens
    end within what is left. ``draw`` is that hash; sorting by epoch and draw gives the mixture's order. A pass is cut
    into blocks by the hash, about BLOCK_ROWS rows each, so a source that has a third of all rows is dealt to as many
    tasks as its blocks. Null sources are a source of their own. Repeated rows are drawn alike. Columns of docs
    named epoch or draw are replaced; any other names are kept as they are. Null and empty texts are one token. Rows
    that are alike fit together or not at all. Very long texts are counted whole. An empty table gives an empty result.
    """
    docs = docs.drop(*[c for c in ("epoch", "draw") if c in docs.columns])
    sizes = cut(source_sizes(docs, source, text))
    spent = budget if budget is not None else (sizes.agg(F.sum("tokens")).first()[0] or 0)
    plan = weights(sizes, solve_exponent(sizes, target, spent), spent)
    blocks = F.least(F.ceil(F.col("docs") / BLOCK_ROWS), F.greatest(F.lit(BLOCKS), F.ceil(F.sqrt("docs"))))
    plan = cut(plan.select(F.col("source").alias("of"), "passes", "rest", blocks.cast("int").alias("blocks")))
    # a row's own columns are one struct, so their names clash with none of those beside it
    row = F.struct(*[col(c) for c in docs.columns]).alias("row")
    marked = docs.select(row, col(source).alias("s"), col(key).alias("k"), F.coalesce(col(text), F.lit("")).alias("t"), tokens(text).alias("tokens"))
    order = lambda epoch: F.xxhash64("k", "t", epoch, F.lit(seed))
    marked = marked.join(F.broadcast(plan) if _small(plan) else plan, F.col("s").eqNullSafe(F.col("of"))).drop("of").withColumn("at", order(F.col("passes")))
    marked = marked.withColumn("block", F.floor((F.col("at").cast("double") / 2.0**64 + 0.5) * F.col("blocks")))
    # narrow rows of the partial pass: the text itself isn't shuffled to find who fits
    narrow = marked.where("rest > 0").select("s", "block", "at", "tokens", "rest")
    sums = narrow.groupBy("s", "block").agg(F.sum("tokens").alias("t"), F.first("rest").alias("rest"))
    ahead = Window.partitionBy("s").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    sums = sums.withColumn("before", F.coalesce(F.sum("t").over(ahead), F.lit(0)))
    # in all blocks but one of a source everything fits or nothing does
    edge = sums.where("before <= rest AND before + t > rest").select("s", "block", "before", "rest")
    inside = narrow.join(edge.select(F.col("s").alias("es"), F.col("block").alias("eb"), "before"), F.col("s").eqNullSafe(F.col("es")) & (F.col("block") == F.col("eb")))
    run = Window.partitionBy("s").orderBy("at").rangeBetween(Window.unboundedPreceding, 0)  # rows drawn alike fit together
    last = inside.withColumn("upto", F.col("before") + F.sum("tokens").over(run)).where("upto <= rest").groupBy("s").agg(F.max("at").alias("last"))
    limit = edge.select("s", F.col("block").alias("edge")).join(last.withColumnRenamed("s", "ls"), F.col("s").eqNullSafe(F.col("ls")), "left").drop("ls")
    limit = cut(limit.withColumnRenamed("s", "ls"))
    out = marked.join(F.broadcast(limit) if _small(limit) else limit, F.col("s").eqNullSafe(F.col("ls")), "left")
    fits = (F.col("rest") > 0) & ((F.col("block") < F.col("edge")) | ((F.col("block") == F.col("edge")) & (F.col("at") <= F.col("last"))))
    times = F.col("passes") + F.coalesce(fits, F.lit(False)).cast("int")
    out = out.where(times > 0).withColumn("epoch", F.explode(F.sequence(F.lit(0), times - 1)))
    return out.select("row.*", "epoch", order(F.col("epoch")).alias("draw"))


def in_order(mixed: DataFrame) -> DataFrame:
    """What mix_sources gives, sorted by epoch and draw: one range shuffle of the rows, so the files that are written
    from it, taken by number, hold the mixture in its order."""
    return mixed.repartitionByRange("epoch", "draw").sortWithinPartitions("epoch", "draw")


#: A table of sources of up to so many rows is broadcast; a larger one is joined by shuffle.
BROADCAST_SOURCES = 100_000


def _small(table: DataFrame) -> bool:
    return table.limit(BROADCAST_SOURCES + 1).count() <= BROADCAST_SOURCES


def op5_mixing(docs: DataFrame) -> DataFrame:
    mixed = mix_sources(docs.select("doc_id", "text", "source"))
    return mixed.select("doc_id", "source", "epoch", "draw", tokens().alias("tokens"))


def brute_force(docs: list[tuple], exponent: float, budget: int, draw) -> list[tuple]:
    """(doc_id, source, epoch) of (doc_id, source, tokens) rows by plain Python; draw(doc_id, epoch) is the hash."""
    sizes: dict = {}
    for _, s, t in docs:
        sizes[s] = sizes.get(s, 0) + t
    total, out = sum(v**exponent for v in sizes.values()), []
    for s, n in sizes.items():
        quota = math.floor(n**exponent / total * budget)
        passes, rest = divmod(quota, n)
        own = [(d, t) for d, x, t in docs if x == s]
        out += [(d, s, e) for d, _ in own for e in range(passes)]
        spent = 0
        for d, t in sorted(own, key=lambda x: draw(x[0], passes)):
            spent += t
            if spent > rest:
                break
            out.append((d, s, passes))
    return out

"""Mixing sources to target weights by Pareto order sampling, in DataFrame operations only.

Every source gets a target in words: its weight's share of ``budget`` times all words, at most
``max_copies`` times its own, the excess going to the others by weight. All documents of a source
then expect target / size copies. The whole part is taken for certain; of the rest, documents are
ranked by random odds divided by inclusion odds (Pareto order sampling) and the first of this order
are taken up to the words that the target still lacks, to the nearest document. With ``weight`` a
document's expected copies are in proportion to it, at most ``max_copies``, and inclusion odds
differ inside a source too.

Random numbers are digests of the row and a seed, so reruns agree. The cut of a source is found without sorting
it: counts of words in ``COARSE`` bins for each unit of the order's logarithm give the coarse bin of the cut, counts in
``bins`` of it the fine bin, and only the documents of that one are ordered. What decides is one row per source.

Null texts have size 0 and null sources are a source of their own, the last. Equal rows (id, text)
have equal ranks and are taken or left together. Sources without words get target 0. An empty table
gives an empty result. Extra columns are kept, but for those named as the added ones (``ADDED``), which are replaced.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .work import Apart, cut

WORD = r"[^\x20\x09-\x0D]+"
SCALE = 1 << 52
#: coarse bins for each unit of the logarithm of the order
COARSE = 16
ADDED = ("size", "source_size", "target", "copies", "taken")


def targets(sizes: DataFrame, pattern: tuple[int, ...] = (3, 1, 2), budget: float = 1.5, max_copies: float = 2.0) -> DataFrame:
    """sizes (source, source_size) with weight and target: sources fill in order of cap / weight until the rest share alike."""
    place = F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last()))
    weighed = sizes.withColumn("weight", F.element_at(F.array(*[F.lit(w) for w in pattern]), (place - 1) % len(pattern) + 1).cast("double"))
    capped = weighed.withColumn("cap", max_copies * F.col("source_size"))
    order = Window.orderBy(F.col("cap") / F.col("weight"), F.col("source").asc_nulls_last())
    whole = Window.partitionBy()
    level = (F.sum(budget * F.col("source_size")).over(whole) - F.coalesce(F.sum("cap").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0))) / F.sum("weight").over(order.rowsBetween(0, Window.unboundedFollowing))
    levels = capped.withColumn("level", level)
    share = F.min(F.when(F.col("level") <= F.col("cap") / F.col("weight"), F.struct((F.col("cap") / F.col("weight")).alias("full"), "source", "level"))).over(whole)["level"]
    return levels.select("source", "source_size", "weight", F.when(share.isNull(), F.col("cap")).otherwise(F.least("cap", F.col("weight") * share)).alias("target"))


def mix(docs: DataFrame, seed: str = "mix", pattern: tuple[int, ...] = (3, 1, 2), budget: float = 1.5, max_copies: float = 2.0, bins: int = 1024, weight: str | None = None, id_col: str = "doc_id", text: str = "text", source: str = "source") -> DataFrame:
    """docs with size, source_size, target, copies and taken."""
    back = Apart(docs)
    id_col, text, source, weight = (back.get(c) if c else None for c in (id_col, text, source, weight))
    digest = F.md5(F.concat_ws("|", F.lit(seed), F.col(id_col).cast("string"), F.col(text)))
    unit = (F.conv(F.substring(digest, 1, 13), 16, 10).cast("double") + 0.5) / float(SCALE)
    sized = back.frame.withColumn("size", F.coalesce(F.regexp_count(F.col(text), F.lit(WORD)), F.lit(0)).cast("long")).withColumn("_u", unit)
    thin = cut(sized.select(F.col(source).alias("source"), F.col(id_col).alias("id"), "size", "_u", (F.col(weight).cast("double") if weight else F.lit(1.0)).alias("w")), "mix")
    goal = cut(targets(thin.groupBy("source").agg(F.sum("size").alias("source_size")), pattern, budget, max_copies), "mix-targets")
    rate = _rates(thin, goal, max_copies, bool(weight))
    z, expected = _order(max_copies)
    drawn = _on_source(thin, rate).select("source", "id", "size", "_u", "w", "rate", "target")
    drawn = drawn.withColumn("e", expected).withColumn("z", z).withColumn("bin", F.floor(bins * F.log("z"))).withColumn("coarse", F.floor(COARSE * F.log("z")))
    by_source = Window.partitionBy("source")

    def reached(sums: DataFrame, place: str, before: str) -> DataFrame:
        """Of rows (source, place, words, lack): the last place before which less than lack is taken, and what is taken before it."""
        running = by_source.orderBy(F.col(place).asc_nulls_first()).rowsBetween(Window.unboundedPreceding, -1)
        upto = sums.withColumn("before", F.col(before) + F.coalesce(F.sum("words").over(running), F.lit(0)))
        found = upto.where(F.col(place).isNotNull() & (F.col("before") <= F.col("lack")))
        return found.groupBy("source").agg(F.max_by(F.struct(place, "before", "lack"), place).alias("e")).select("source", "e.*")

    words = F.sum(F.when(F.col("z").isNotNull(), F.col("size")).otherwise(0)).alias("words")
    first = drawn.groupBy("source", "coarse").agg(words, F.sum(F.floor("e") * F.col("size")).alias("sure"), F.first("target").alias("target"))
    first = first.withColumn("lack", F.col("target") - F.sum("sure").over(by_source)).withColumn("none", F.lit(0).cast("long"))
    edge = cut(reached(first, "coarse", "none"), "mix-coarse")
    second = _on_source(drawn, edge.select("source", F.col("coarse").alias("edge"), F.col("before").alias("start"), "lack")).where("coarse = edge")
    second = second.groupBy("source", "bin").agg(words, F.first("start").alias("start"), F.first("lack").alias("lack"))
    edge = reached(second, "bin", "start")
    near = _on_source(drawn, edge.withColumnRenamed("bin", "edge_bin")).where("bin = edge_bin").select("source", "id", "size", "z", "before", "lack")
    upto = F.sum("size").over(by_source.orderBy("z", "id"))
    taken = near.withColumn("sum", F.col("before") + upto).where(F.col("sum") - F.col("size") / 2 <= F.col("lack"))
    last = taken.groupBy("source").agg(F.max(F.struct("z", "id")).alias("last"))
    decided = _on_source(_on_source(rate, edge.select("source", F.col("bin").alias("edge_bin")), "left"), last, "left")
    decided = cut(decided.withColumnRenamed("source", "_source"), "mix-decided")
    all_docs = sized.withColumn("w", F.col(weight).cast("double") if weight else F.lit(1.0)).join(decided, F.col(source).eqNullSafe(F.col("_source")), "left")
    all_docs = all_docs.withColumn("e", expected).withColumn("z", z)
    bin_of = F.floor(bins * F.log("z"))
    key = F.struct(F.col("z"), F.col(id_col).alias("id"))
    more = F.coalesce((bin_of < F.col("edge_bin")) | ((bin_of == F.col("edge_bin")) & (key <= F.col("last"))), F.lit(False))
    copies = (F.floor("e") + F.when(more, 1).otherwise(0)).cast("long")
    return back.named(all_docs.withColumn("copies", copies).withColumn("taken", F.col("copies") * F.col("size")), ADDED)


def _on_source(left: DataFrame, right: DataFrame, how: str = "inner") -> DataFrame:
    """left with the columns of right for the same source, null like any other."""
    right = right.withColumnRenamed("source", "_right_source")
    return left.join(right, F.col("source").eqNullSafe(F.col("_right_source")), how).drop("_right_source")


def _order(max_copies: float) -> tuple:
    """Pareto order of a row and its expected copies, from columns _u, w and rate."""
    e = F.least(F.lit(float(max_copies)), F.col("w") * F.col("rate"))
    p = F.col("e") - F.floor("e")
    z = F.when(p > 0, (F.col("_u") / (1 - F.col("_u"))) * ((1 - p) / p))
    return z, F.coalesce(e, F.lit(0.0))


def _rates(thin: DataFrame, goal: DataFrame, max_copies: float, weighted: bool) -> DataFrame:
    """goal with rate: expected copies of weight 1. Weights that reach max_copies are set aside until none is added."""
    zero = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(0.0)
    if not weighted:
        return goal.withColumn("rate", zero)
    rate, before = cut(goal.withColumn("rate", F.lit(0.0)), "mix-rate"), None
    while True:
        full = F.coalesce(F.col("w") * F.col("rate") >= max_copies, F.lit(False))
        joined = _on_source(thin, rate).select("source", "size", "w", full.alias("full"))
        sums = joined.groupBy("source").agg(F.sum(F.when(F.col("full"), max_copies * F.col("size")).otherwise(0.0)).alias("set_aside"), F.sum(F.when(~F.col("full"), F.col("w") * F.col("size")).otherwise(0.0)).alias("open"), F.sum(F.col("full").cast("long")).alias("n"))
        found = F.when(F.col("open") > 0, F.greatest("rate", (F.col("target") - F.col("set_aside")) / F.col("open"))).otherwise(F.col("rate"))
        rate = cut(_on_source(rate, sums, "left").select("source", "source_size", "weight", "target", F.coalesce(found, F.col("rate")).alias("rate"), F.coalesce("n", F.lit(0)).alias("n")), "mix-rate")
        now = rate.agg(F.sum("n")).first()[0]
        rate = rate.drop("n")
        if now == before:
            return rate
        before = now

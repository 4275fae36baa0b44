"""Mix sources to target weights by pivotal dependent rounding: DataFrame functions only.

A source's target over its size is the mean number of copies of its documents; the whole part is certain and the
fraction is rounded.  Two documents with open fractions meet, and word mass moves from one to the other, in a random
direction whose odds keep both means, until one fraction is 0 or 1.  So every meeting keeps the source's words exactly,
and only the last open document of a source is rounded on its own, to the nearer side; one
settled document of about the size of that error is turned to make it good.  Documents meet within blocks of FAN; the one left
open in each block goes on to the next level, in blocks of FAN again: a reduction tree of depth log(rows) / log(FAN).

Null text has size 0.  Null sources are one source, last in order.  Rows equal in id, source and size share a decision
(every one of them is taken as often).  An empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from foldspan.llm.common import fresh, pin, small, table

# Weights of the sources in code point order, repeating.
WEIGHTS = [5, 2, 1]
SHARE, AT_MOST = 1.5, 2.0
FAN, SEED = 256, 17
EPS = 1e-9


def word_count(text: Column) -> Column:
    """Number of runs of other characters than space and tab to carriage return."""
    blanks = r"[\x20\x09-\x0D]+"
    return F.when(text.isNull(), 0).otherwise(F.size(F.array_remove(F.split(text, blanks), ""))).cast("long")


def targets(sizes: DataFrame, weights=tuple(WEIGHTS), share: float = SHARE, at_most: float = AT_MOST) -> DataFrame:
    """(source, source_size) -> and target, in words.

    Sharing by weight with the excess of full sources reshared until none is above its limit has one outcome: a level x
    with target = min(limit, weight * x).  Sources are ordered by limit / weight; the first source at which the rest of
    the words, spread over the weights not yet passed, stays below that ratio gives x.  The window is over sources (one
    row each), not over documents.
    """
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), ((F.col("rank") - 1) % len(weights) + 1).cast("int"))
    ranked = (
        sizes.withColumn("rank", F.row_number().over(W.orderBy(F.col("source").cast("binary").asc_nulls_last())))
        .withColumn("weight", weight)
        .withColumn("most", at_most * F.col("source_size"))
    )
    order = W.orderBy(F.col("most") / F.col("weight"), "rank")
    whole = W.partitionBy()
    levels = (
        ranked.withColumn("total", share * F.sum("source_size").over(whole))
        .withColumn("passed", F.coalesce(F.sum("most").over(order.rowsBetween(W.unboundedPreceding, -1)), F.lit(0.0)))
        .withColumn("open_weight", F.sum("weight").over(order.rowsBetween(0, W.unboundedFollowing)))
        .withColumn("level", F.greatest(F.lit(0.0), F.col("total") - F.col("passed")) / F.col("open_weight"))
        .withColumn("here", F.when(F.col("level") <= F.col("most") / F.col("weight"), F.col("level")))
    )
    x = F.coalesce(F.max("here").over(whole), F.lit(float("inf")))
    return levels.withColumn("target", F.least(F.col("most"), F.col("weight") * x)).select("source", "source_size", "target")


def uniform(*key: Column) -> Column:
    """A repeatable number in [0, 1) from a key."""
    return F.pmod(F.xxhash64(*key), F.lit(1 << 30)).cast("double") / float(1 << 30)


def _meet(state: Column, doc: Column) -> Column:
    """The open document of a block meets the next one.  p is the open fraction, m the words that p = 1 stands for."""
    a, b = state["open"], doc
    # Words that move either way until a fraction is 0 or 1.
    up = F.least((1 - a["p"]) * a["m"], b["p"] * b["m"])
    down = F.least(a["p"] * a["m"], (1 - b["p"]) * b["m"])
    to_a = b["u"] * (up + down) < down
    moved = F.when(to_a, up).otherwise(-down)
    pa, pb = a["p"] + moved / a["m"], b["p"] - moved / b["m"]
    snap = lambda p: F.when(p < EPS, 0.0).when(p > 1 - EPS, 1.0).otherwise(p)
    qa, qb = snap(pa), snap(pb)
    a2 = a.withField("p", qa)
    b2 = b.withField("p", qb)
    a_done = (qa == 0) | (qa == 1)
    met = F.struct(F.when(a_done, b2).otherwise(a2).alias("open"), F.concat(state["done"], F.array(F.when(a_done, a2).otherwise(b2))).alias("done"))
    return F.when(a.isNull(), F.struct(doc.alias("open"), state["done"].alias("done"))).otherwise(met)


def round_copies(units: DataFrame, fan: int = FAN, seed: int = SEED) -> DataFrame:
    """``units`` (source, doc_id, size, rows, p, m) with 0 < p < 1 and m > 0 -> the same with p rounded to 0 or 1.

    Each level shuffles only (source, block) arrays of at most about ``2 * fan`` small rows; hot sources are many blocks.
    """
    kind = "struct<u:double,doc_id:{0},size:bigint,rows:bigint,p:double,m:double>".format(units.schema["doc_id"].dataType.simpleString())
    open_now, done, level = units, [], 0
    per_source = pin(open_now.groupBy(F.col("source").alias("source__")).agg(F.count(F.lit(1)).alias("left")))
    while True:
        rand = uniform(F.col("doc_id"), F.col("size"), F.lit(seed), F.lit(level))
        block = F.pmod(F.xxhash64("doc_id", "size", F.lit(seed + 1), F.lit(level)), F.greatest(F.ceil(F.col("left") / fan), F.lit(1)).cast("long"))
        here = open_now.join(small(per_source), F.col("source").eqNullSafe(F.col("source__"))).drop("source__")
        folded = (
            here.select("source", block.alias("block"), F.struct(rand.alias("u"), "doc_id", "size", "rows", "p", "m").cast(kind).alias("doc"))
            .groupBy("source", "block")
            .agg(F.array_sort(F.collect_list("doc")).alias("docs"))
            .select("source", F.aggregate("docs", F.struct(F.lit(None).cast(kind).alias("open"), F.array().cast(f"array<{kind}>").alias("done")), lambda s, d: _meet(s, d)).alias("s"))
        )
        folded = pin(folded)
        done.append(folded.select("source", F.explode("s.done").alias("d")).select("source", "d.*").drop("u"))
        open_now = folded.select("source", "s.open.*").drop("u")
        open_now = open_now.where(F.col("p").isNotNull())
        settled = (F.col("p") == 0) | (F.col("p") == 1)
        done.append(open_now.where(settled))
        open_now = open_now.where(~settled)
        per_source = pin(open_now.groupBy(F.col("source").alias("source__")).agg(F.count(F.lit(1)).alias("left")))
        level += 1
        if per_source.where("left > 1").isEmpty():
            break
    # At most one document of a source is still open: it is rounded to the nearer side, and the words this is off are
    # made up by turning the one settled document whose size comes nearest to them, if that lowers the error.
    last = pin(open_now)
    off = last.select(F.col("source").alias("source__"), ((F.when(F.col("p") >= 0.5, 1.0).otherwise(0.0) - F.col("p")) * F.col("m")).alias("off"))
    out = last.withColumn("p", F.when(F.col("p") >= 0.5, 1.0).otherwise(0.0))
    settled = done[0]
    for d in done[1:]:
        settled = settled.unionByName(d)
    gap = F.abs(F.col("m") - F.abs("off"))
    turn = (
        settled.join(small(off), F.col("source").eqNullSafe(F.col("source__")))
        .where(((F.col("off") > 0) & (F.col("p") == 1)) | ((F.col("off") < 0) & (F.col("p") == 0)))
        .where(gap < F.abs("off"))
        .groupBy("source__")
        .agg(F.min(F.struct(gap.alias("gap"), "doc_id", "size")).alias("best"))
        .select("source__", F.col("best.doc_id").alias("id__"), F.col("best.size").alias("size__"))
    )
    this = F.col("source").eqNullSafe(F.col("source__")) & F.col("doc_id").eqNullSafe(F.col("id__")) & (F.col("size") == F.col("size__"))
    turned = settled.join(small(pin(turn)), this, "left").withColumn("p", F.when(F.col("size__").isNotNull(), 1 - F.col("p")).otherwise(F.col("p")))
    return out.unionByName(turned.drop("source__", "id__", "size__"))


def mix(sized: DataFrame, weights=tuple(WEIGHTS), share: float = SHARE, at_most: float = AT_MOST, fan: int = FAN, seed: int = SEED) -> DataFrame:
    """``sized`` (doc_id, source, size) -> one row for each different row of it: doc_id, source, size, rows (how many
    rows of the input are equal to it), source_size, target, copies."""
    units = pin(sized.groupBy("doc_id", "source", "size").agg(F.count(F.lit(1)).alias("rows")))
    goals = pin(targets(units.groupBy("source").agg(F.sum(F.col("size") * F.col("rows")).alias("source_size")), weights, share, at_most))
    rate = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(0.0)
    # One row for each source: broadcast while they are few, so that a hot source is not dealt to one task.
    g = small(goals.withColumnRenamed("source", "source__"))
    planned = (
        units.join(g, F.col("source").eqNullSafe(F.col("source__"))).drop("source__")
        .withColumn("rate", rate)
        .withColumn("whole", F.floor(F.col("rate") + EPS))
        .withColumn("p", F.greatest(F.lit(0.0), F.col("rate") - F.col("whole")))
        .withColumn("m", (F.col("size") * F.col("rows")).cast("double"))
    )
    is_open = (F.col("p") > EPS) & (F.col("p") < 1 - EPS) & (F.col("m") > 0)
    closed = planned.where(~is_open).select("doc_id", "source", "size", "rows", F.lit(0.0).alias("p"))
    rounded = round_copies(planned.where(is_open).select("source", "doc_id", "size", "rows", "p", "m"), fan, seed)
    both = closed.unionByName(rounded.select("doc_id", "source", "size", "rows", "p"))
    whole = F.floor(rate + EPS)
    return (
        both.join(g, F.col("source").eqNullSafe(F.col("source__"))).drop("source__")
        .select("doc_id", "source", "size", "rows", "source_size", "target", (whole + F.col("p")).cast("int").alias("copies"))
    )


def mixed_documents(docs: DataFrame, **how) -> DataFrame:
    """The rows of ``docs`` (any columns; doc_id, source and text are read), each as often as the mix takes it."""
    size, times, i, s, n, again = (fresh(docs, x) for x in ("size__", "copies__", "id__", "source__", "n__", "time__"))
    sized = docs.withColumn(size, word_count(F.col("text")))
    taken = mix(sized.select("doc_id", "source", F.col(size).alias("size")), **how).where("copies > 0")
    k = taken.select(F.col("doc_id").alias(i), F.col("source").alias(s), F.col("size").alias(n), F.col("copies").alias(times))
    same = F.col("doc_id").eqNullSafe(F.col(i)) & F.col("source").eqNullSafe(F.col(s)) & (F.col(size) == F.col(n))
    return sized.join(k, same).withColumn(again, F.explode(F.sequence(F.lit(1), F.col(times)))).select(*docs.columns)


def op4_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "source", word_count(F.col("text")).alias("size"))
    return mix(docs).select(
        F.explode(F.array_repeat("doc_id", F.col("rows").cast("int"))).alias("doc_id"),
        "size", "source_size", "target", (F.col("size") * F.col("copies")).alias("taken"),
    )

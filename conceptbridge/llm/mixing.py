"""Mixing sources to target weights with DataFrame functions alone.

Each document gets a hash-random key.  Within a source, documents are ordered by key in two
levels: a bucket is a range of keys, and buckets are summed and prefix-summed per source.  The
bucket in which a source's budget ends is sorted and prefix-summed by document, which gives the
document where the cut falls.  All others only compare their key with that one's: no texts are
shuffled, no task sees more than one bucket of one source, and no step depends on how rows lie in partitions.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import shuffle_width, workspace, written

WEIGHT_CYCLE = 3
MOST_EPOCHS = 3
SEED = "mix-1"
#: Rows of a bucket, about, and rows of the plan (one a source) that a join may broadcast; above, it shuffles.
BUCKET_ROWS, BROADCAST_SOURCES = 50_000, 100_000


def size_of(text: Column) -> Column:
    """Words between white space; null text has none."""
    return F.coalesce(F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long")


def targets(sizes: DataFrame) -> DataFrame:
    """Adds target to rows with source and source_size, one row per source.

    Sources in code-point order, null last, weigh 1, 2, 3, repeating.  All sizes together
    are shared by weight; a source stops at three times its size and the rest is shared
    again.  Sources that stop are those with the least size for their weight, so in that
    order the sources before the first that can take its share are the ones that stop.
    """
    rank = F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last()))
    ranked = sizes.withColumn("weight", ((rank - 1) % WEIGHT_CYCLE + 1).cast("double"))
    by_room = Window.orderBy(F.col("source_size") / F.col("weight"), F.col("source").asc_nulls_last())
    before, after = by_room.rowsBetween(Window.unboundedPreceding, -1), by_room.rowsBetween(0, Window.unboundedFollowing)
    everything = Window.partitionBy()
    cap = (F.col("source_size") * MOST_EPOCHS).cast("double")
    left = F.sum("source_size").over(everything) - F.coalesce(F.sum(F.col("source_size") * MOST_EPOCHS).over(before), F.lit(0))
    shared = ranked.withColumns({"rest": left.cast("double"), "weights": F.sum("weight").over(after), "cap": cap})
    level = shared.withColumn("fits", F.col("rest") * F.col("weight") <= F.col("cap") * F.col("weights"))
    first = F.struct(F.col("source_size") / F.col("weight"), F.col("source").isNull(), F.col("source"), F.col("rest"), F.col("weights"))
    least = level.withColumn("at", F.min(F.when(F.col("fits"), first)).over(everything))
    share = F.col("at.rest") * F.col("weight") / F.col("at.weights")
    return least.select(*sizes.columns, F.coalesce(F.least("cap", share), F.col("cap")).alias("target"))


def keyed(docs: DataFrame) -> DataFrame:
    """docs with mix_group (its source) and mix_key (random, but the same in each run); rows without an id are told apart by their text."""
    name = F.coalesce(F.col("doc_id").cast("string"), F.concat(F.lit("none:"), F.coalesce("text", F.lit(""))))
    group = F.when(F.col("source").isNull(), F.lit("-")).otherwise(F.concat(F.lit("+"), F.col("source")))
    return docs.withColumns({"mix_key": F.md5(F.concat_ws(":", F.lit(SEED), name)), "mix_group": group})


def cuts(rows: DataFrame) -> DataFrame:
    """The plan, a row a source: mix_group, source_size, target, epochs, cut (key, id and size of the document where the budget ends), cut_words (of it).

    rows are slim: doc_id, source, size, mix_key, mix_group.
    """
    spark = rows.sparkSession
    buckets = max(4 * shuffle_width(spark), -(-rows.count() // BUCKET_ROWS))
    digits = 1
    while 16**digits < buckets:
        digits += 1
    bucket = F.floor(F.conv(F.substring("mix_key", 1, digits), 16, 10).cast("long") * buckets / 16**digits)
    rows = rows.withColumn("mix_bucket", bucket)
    parts = rows.groupBy("mix_group", "mix_bucket").agg(F.first("source").alias("source"), F.sum("size").alias("part"))
    goal = targets(parts.groupBy("mix_group").agg(F.first("source").alias("source"), F.sum("part").alias("source_size")))
    budget = F.floor("target").cast("long")
    epochs = F.when(F.col("source_size") > 0, F.expr("cast(floor(target) as bigint) div source_size")).otherwise(F.lit(0).cast("long"))
    goal = goal.withColumn("epochs", epochs).withColumn("rest", budget - F.col("epochs") * F.col("source_size"))
    in_source = Window.partitionBy("mix_group").orderBy("mix_bucket").rowsBetween(Window.unboundedPreceding, -1)
    base = parts.select("mix_group", "mix_bucket", "part", F.coalesce(F.sum("part").over(in_source), F.lit(0)).alias("base"))
    last = base.join(goal.select("mix_group", "rest"), "mix_group").where("base <= rest and rest < base + part").select("mix_group", "mix_bucket", (F.col("rest") - F.col("base")).alias("left"))
    inside = rows.join(last, ["mix_group", "mix_bucket"]).groupBy("mix_group", "mix_key", "doc_id", "size").agg(F.first("left").alias("left"), F.count(F.lit(1)).alias("rows"))
    before = Window.partitionBy("mix_group").orderBy("mix_key", "doc_id", "size").rowsBetween(Window.unboundedPreceding, -1)
    at = inside.withColumn("left", F.col("left") - F.coalesce(F.sum(F.col("size") * F.col("rows")).over(before), F.lit(0))).where("left >= 0 and left < size * rows")
    cut = at.select("mix_group", _place().alias("cut"), F.expr("left div rows").alias("cut_words"))
    return goal.join(cut, "mix_group", "left").select("mix_group", "source_size", "target", "epochs", "cut", "cut_words")


def _place() -> Column:
    """A document's place in its source; equal keys have equal ids or none."""
    return F.struct(F.col("mix_key").alias("key"), F.coalesce(F.col("doc_id").cast("string"), F.lit("")).alias("id"), F.col("size").alias("size"))


def planned(docs: DataFrame) -> DataFrame:
    """keyed() docs (with size) and their source's plan, epochs (times that a document is taken whole) and partial (words beside that)."""
    rows = written(docs.select("doc_id", "source", "size", "mix_key", "mix_group"), workspace(docs.sparkSession)) if "text" in docs.columns else docs
    plan = written(cuts(rows), workspace(docs.sparkSession))
    both = docs.join(F.broadcast(plan) if plan.count() <= BROADCAST_SOURCES else plan, "mix_group")
    partial = F.when(_place() < F.col("cut"), F.col("size")).when(_place() == F.col("cut"), F.col("cut_words")).otherwise(F.lit(0)).cast("long")
    return both.withColumn("partial", F.coalesce(partial, F.lit(0).cast("long")))


def mix(docs: DataFrame) -> DataFrame:
    """doc_id, size, source_size, target, taken for every row of docs.

    A source's whole words budget is the floor of its target: all its documents are taken as
    often as the budget holds the source, then documents in key order until the last is cut
    where the budget ends.  So taken words meet the target to less than one word, and no
    document exceeds three times its size.  The key is a hash of the id, so reruns agree;
    rows that share an id follow one another by size, and rows that share both share equally what
    words are left for them (less than a word a row is lost).  Empty and null texts have size 0 and
    are never taken; a null source is a source; an empty table gives an empty result; other columns are not read.
    """
    rows = keyed(docs.select("doc_id", "source", "text")).withColumn("size", size_of(F.col("text")))
    slim = written(rows.select("doc_id", "source", "size", "mix_key", "mix_group"), workspace(docs.sparkSession))  # texts are read once
    return planned(slim).select("doc_id", "size", "source_size", "target", (F.col("epochs") * F.col("size") + F.col("partial")).alias("taken"))


def mixed_documents(docs: DataFrame) -> DataFrame:
    """The mix itself, with the columns of docs: a row for each time a document is taken.

    The one document of a source that the budget cuts keeps its first words, parted by
    single spaces, and n_chars follows if there is such a column.
    """
    columns = docs.columns
    packed = keyed(docs.select("doc_id", "source", "text", F.struct(*columns).alias("mix_row"))).withColumn("size", size_of(F.col("text")))
    rows = planned(packed)
    words = F.filter(F.split("text", r"[\x20\x09-\x0D]+"), lambda w: w != "")
    cut = F.array_join(F.slice(words, 1, F.greatest(F.lit(1), F.col("partial").cast("int"))), " ")
    copies = F.flatten(F.array(
        F.when(F.col("epochs") > 0, F.array_repeat(F.lit(True), F.col("epochs").cast("int"))).otherwise(F.array().cast("array<boolean>")),
        F.when(F.col("partial") > 0, F.array(F.col("partial") == F.col("size"))).otherwise(F.array().cast("array<boolean>")),
    ))
    out = rows.where("size > 0").withColumn("whole", F.explode(copies))
    text = F.when(F.col("whole"), F.col("mix_row.text")).otherwise(cut)
    new = {"text": text, "n_chars": F.when(F.col("whole"), F.col("mix_row.n_chars")).otherwise(F.length(text)).cast(dict(docs.dtypes).get("n_chars", "long"))} if "n_chars" in columns else {"text": text}
    return out.select(*[new.get(c, F.col(f"mix_row.`{c}`")).alias(c) for c in columns])

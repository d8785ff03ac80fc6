"""Mixing sources to target weights by weighted fair queueing, with DataFrame functions only.

Each source is a queue of its documents in a shuffled order that depends on the id alone; a source short of its
target is queued a second time. A document's virtual start and finish are the words queued before it, and with it,
divided by the source's target. The document in service when its source reaches the target is sent in two packets, cut
there. The packets of all sources are sorted by virtual finish into one schedule, which is truncated at the total
budget: what comes before is taken, the packet at the end as far as the budget goes.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from claimgraph.llm.text import WORD, n_words, text_or_empty
from claimgraph.plans.scratch import materialize

#: Words the mix has for each word of the input, the weights in order of the sources, the largest share of a source.
BUDGET, WEIGHTS, MOST = 1.5, (3, 1, 2), 2.0
#: Ranges of virtual time 0 to 1 that are sorted apart.
RANGES = 4096


def targets(sized: DataFrame, budget: float = BUDGET, weights: tuple[int, ...] = WEIGHTS, most: float = MOST) -> DataFrame:
    """``<source, size>`` -> ``<source, source_size, weight, target, budget>``, one row per source.

    Sources in code-point order, null last, weigh ``weights`` in turn. Targets share budget x all sizes by weight;
    none exceeds ``most`` x its source's size, and what that leaves over goes to the others by weight. Sorted by the
    share at which a source is full, the common share follows from sums over the full ones: no iteration.
    """
    per = sized.groupBy("source").agg(F.sum("size").alias("source_size"))
    # a row per source here: the windows without a key see the few sources, not their documents
    place = F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1
    choice = F.element_at(F.array(*[F.lit(w) for w in weights]), (place % len(weights) + 1).cast("int"))
    full_at = F.col("source_size") * F.lit(float(most)) / F.col("weight")
    ranked = per.withColumn("weight", choice.cast("long")).withColumn("full_at", full_at)
    up = Window.orderBy("full_at", F.col("source").asc_nulls_last())
    before, from_here = up.rowsBetween(Window.unboundedPreceding, -1), up.rowsBetween(Window.currentRow, Window.unboundedFollowing)
    whole = Window.partitionBy()
    shared = ranked.withColumn("spent", F.coalesce(F.sum("source_size").over(before), F.lit(0)) * F.lit(float(most)))
    shared = shared.withColumn("left", F.sum("weight").over(from_here)).withColumn("total", F.sum("source_size").over(whole))
    shared = shared.withColumn("share", (F.col("total") * F.lit(float(budget)) - F.col("spent")) / F.col("left"))
    # filling one more source raises the share of the others while it is below its own share, and lowers it after
    level = F.max("share").over(whole)
    target = F.least(F.col("source_size") * F.lit(float(most)), F.col("weight") * level)
    shared = shared.withColumn("target", F.coalesce(target, F.col("source_size") * F.lit(float(most))))
    return shared.select("source", "source_size", "weight", "target", F.floor(F.col("total") * F.lit(float(budget))).alias("budget"))


def _queued(sized: DataFrame) -> DataFrame:
    """Adds ``before``: words of the source that are queued ahead of the row. ``order`` is 32 hex digits.

    A source may hold a third of all rows, so no window spans one: sums per (source, first three digits) are
    accumulated over at most 4,096 rows a source and added to the running sum inside each such range.
    """
    cells = sized.withColumn("cell", F.substring("order", 1, 3))
    sums = cells.groupBy("source", "cell").agg(F.sum("size").alias("_s"))
    ahead = sums.select("source", "cell", (F.sum("_s").over(Window.partitionBy("source").orderBy("cell")) - F.col("_s")).alias("_a"))
    inside = F.sum("size").over(Window.partitionBy("source", "cell").orderBy("order", "doc_id", "size").rowsBetween(Window.unboundedPreceding, Window.currentRow)) - F.col("size")
    run = cells.withColumn("_i", inside)
    return run.join(ahead.withColumnRenamed("source", "_src").withColumnRenamed("cell", "_cell"), F.col("source").eqNullSafe(F.col("_src")) & (F.col("cell") == F.col("_cell"))).withColumn("before", F.col("_a") + F.col("_i")).drop("_src", "_cell", "_a", "_i", "cell")


def _packets(queue: DataFrame) -> DataFrame:
    """A row a packet, ``words`` and ``ends`` (virtual finish) added: each pass of a document over its queue that begins
    below the target is one, or two if the target falls inside. What begins later is beyond any budget."""
    quota = F.floor("target")

    def passed(number: int) -> list[Column]:
        first = F.col("before") + number * F.col("source_size")
        served = F.greatest(F.lit(0), F.least(F.col("size"), quota - first)).cast("long")
        end = lambda words: (first + words).cast("double") / F.col("target")
        begins = (first < F.col("target")) & (F.col("size") > 0)
        return [F.when(begins & (w > 0), F.struct(F.lit(2 * number + k).alias("packet"), w.alias("words"), e.alias("ends"))) for k, (w, e) in enumerate([(served, end(served)), (F.col("size") - served, end(F.col("size")))])]

    cells = F.filter(F.array(*passed(0), *passed(1)), lambda p: p.isNotNull())
    return queue.withColumn("_p", F.explode(cells)).select("*", "_p.*").drop("_p")


def _sent(packets: DataFrame) -> DataFrame:
    """Adds ``sent``: words of a packet within the budget. The schedule is range-sorted by virtual finish: sums of narrow
    ranges of it are accumulated, over as many rows as there are ranges, and added to the running sum inside each."""
    ranges = F.least(F.lit(2 * RANGES), F.floor(F.col("ends") * RANGES)).cast("int")
    cells = packets.withColumn("cell", ranges)
    sums = cells.groupBy("cell").agg(F.sum("words").alias("_s"))
    ahead = sums.select("cell", (F.sum("_s").over(Window.orderBy("cell")) - F.col("_s")).alias("_a"))
    place = Window.partitionBy("cell").orderBy("ends", F.col("source").asc_nulls_last(), "before", "packet").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    run = cells.withColumn("_i", F.sum("words").over(place) - F.col("words")).join(F.broadcast(ahead), "cell")  # 2 * RANGES + 1 rows
    left = F.col("budget") - F.col("_a") - F.col("_i")
    return run.withColumn("sent", F.greatest(F.lit(0), F.least(F.col("words"), left)).cast("long")).drop("cell", "_a", "_i")


def schedule(docs: DataFrame, text: str = "text", seed: str = "mix", **shares) -> DataFrame:
    """``<doc_id, source, text>`` -> ``doc_id, source, order, size, source_size, target, taken, start, finish``.

    One row per input row. ``taken``: words of the row that the truncated schedule holds, over both its passes.
    ``start`` and ``finish``: virtual times of its first pass, null where the target is 0. Null texts have size 0,
    a null source is a source, repeated rows are queued one after the other, an empty table gives no rows.
    """
    order = F.md5(F.concat_ws("|", F.coalesce(F.col("doc_id").cast("string"), F.lit("")), F.lit(seed)))
    sized = docs.select("doc_id", "source", order.alias("order"), n_words(text_or_empty(text)).alias("size"))
    quota = targets(sized.select("source", "size"), **shares)
    queue = _queued(sized).join(quota.withColumnRenamed("source", "_src"), F.col("source").eqNullSafe(F.col("_src"))).drop("_src", "weight")
    queue = materialize(queue, "queue")  # numbers only; the texts are not read again
    keys = [c for c in queue.columns if c != "budget"]
    sent = _sent(_packets(queue)).groupBy(*keys).agg(F.sum("sent").cast("long").alias("taken"))
    idle = queue.where((F.col("size") == 0) | (F.col("before") >= F.col("target"))).select(*keys, F.lit(0).cast("long").alias("taken"))
    return sent.union(idle).select("doc_id", "source", "order", "size", "source_size", "target", "taken", F.try_divide("before", "target").alias("start"), F.try_divide(F.col("before") + F.col("size"), F.col("target")).alias("finish"))


def mix(docs: DataFrame, text: str = "text", **shares) -> DataFrame:
    """The mixed documents themselves, in the columns of ``docs``, globally range-sorted by virtual finish time.

    A document served twice comes twice; one cut at the budget keeps its first words,
    joined by single spaces. The schedule joins back on
    (doc_id, source, order, size), so a row that repeats an earlier one in these is taken as often as the schedule
    says for both together.
    """
    plan = schedule(docs, text, **shares).where("taken > 0")
    keys = ["doc_id", "source", "size"]
    plan = plan.groupBy(*keys).agg(F.sum("taken").alias("_taken"), F.min("finish").alias("_finish"), F.count(F.lit(1)).alias("_n"))
    sized = docs.withColumn("_size", n_words(text_or_empty(text)))
    on = sized["doc_id"].eqNullSafe(plan["doc_id"]) & sized["source"].eqNullSafe(plan["source"]) & (sized["_size"] == plan["size"])
    both = sized.join(plan, on).select(*[sized[c] for c in docs.columns], "_taken", "_finish", "_size", "_n")
    share = F.ceil(F.col("_taken") / F.col("_n"))
    passes = F.transform(F.sequence(F.lit(0), F.greatest(F.lit(0), F.ceil(share / F.col("_size")) - 1).cast("int")), lambda i: F.least(share - i * F.col("_size"), F.col("_size")))
    out = both.withColumn("_words", F.explode(passes)).where("_words > 0")
    first_words = F.array_join(F.slice(F.regexp_extract_all(F.col(text), F.lit(WORD), F.lit(0)), F.lit(1), F.col("_words").cast("int")), " ")
    kept = F.when(F.col("_words") >= F.col("_size"), F.col(text)).otherwise(first_words)
    cols = [kept.alias(c) if c == text else F.col(c) for c in docs.columns]
    if "n_chars" in docs.columns:
        cols = [F.when(F.col("_words") >= F.col("_size"), F.col(c)).otherwise(F.length(kept)).cast(docs.schema[c].dataType).alias(c) if c == "n_chars" else x for c, x in zip(docs.columns, cols)]
    return out.repartitionByRange(F.col("_finish"), F.col("doc_id")).sortWithinPartitions("_finish", "doc_id").select(*cols)

"""Line deduplication: a suffix array over line-id sequences by prefix doubling."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window as W, functions as F

from spanforest.graph import dense_ids
from spanforest.session import drop_stage, stage

#: A repeated run of lines is deleted from this many words on.
MIN_WORDS = 50
#: Most documents whose deleted ranges are broadcast; beyond it the texts are shuffled.
BROADCAST_ROWS = 200_000


def _words(line):
    """Words between white space, without building them: one more than the gaps of a trimmed line."""
    t = F.trim(F.regexp_replace(line, r"\s+", " "))
    return F.when(t == "", 0).otherwise(F.length(t) - F.length(F.replace(t, F.lit(" "), F.lit(""))) + 1)


def line_positions(docs: DataFrame, id_col: str, text_col: str) -> tuple[DataFrame, int, DataFrame | None]:
    """``(pos, h1, h2, words)`` of lines that occur more than once, the bits of a line number, and
    ``(number, id)`` of documents where positions are made of numbers in place of ids.

    ``pos`` orders all lines of the corpus: the document id, then the line number.  Lines are identified
    by two 64-bit hashes.  A line that occurs once cannot be in a repeated run; it only separates.  Ids that
    leave no room for line numbers in 63 bits are replaced by their rank, which keeps their order.
    """
    lines = F.split(F.col(text_col).cast("string"), "\n")
    keyed = docs.filter(F.col(id_col).isNotNull() & F.col(text_col).isNotNull()).select(F.col(id_col).cast("long").alias("id"), lines.alias("lines"))
    flat = keyed.select("id", F.posexplode("lines").alias("no", "line")).select(
        "id", "no", F.xxhash64("line").alias("h1"), F.xxhash64(F.lit(7), F.col("line")).alias("h2"), _words(F.col("line")).alias("words")
    )
    flat = stage(flat, "lines")
    seen = flat.agg(F.max("no"), F.max("id"), F.min("id")).first()
    bits = (int(seen[0] or 0) + 1).bit_length()  # the position after a document's last line is nobody's
    again = stage(flat.groupBy("h1", "h2").agg(F.count("*").alias("n")).filter("n > 1").select("h1", "h2"), "lines-again")
    held, numbers = flat.join(again, ["h1", "h2"], "left_semi"), None
    if max(abs(seen[1] or 0), abs(seen[2] or 0)).bit_length() + bits > 62:
        numbers = stage(dense_ids(flat.select("id").distinct(), "id", "number").select("number", "id"), "document-numbers")
        held = held.join(numbers, "id").drop("id").withColumnRenamed("number", "id")
    pos = F.col("id") * (1 << bits) + F.col("no")
    # rows that repeat an id repeat its positions: one of them stands for all
    repeated = stage(held.select(pos.alias("pos"), "h1", "h2", "words"), "repeated-lines")
    if repeated.groupBy("pos").agg(F.count("*").alias("n")).filter("n > 1").limit(1).count():
        once = repeated.groupBy("pos").agg(F.min(F.struct("h1", "h2", "words")).alias("s"))
        repeated = stage(once.select("pos", "s.h1", "s.h2", "s.words"), "repeated-lines")
    drop_stage(flat)
    return repeated, bits, numbers


def _named(rows: DataFrame, keys: list[str]) -> DataFrame:
    """Buckets of equal keys, each named by its first position; buckets of one are left out.

    The minimum per bucket is combined before the shuffle; buckets of two and more are written and join
    back, so that a bucket with a large share of all rows can be split between tasks.
    """
    firsts = rows.groupBy(*keys).agg(F.min("pos").alias("name"), F.count("*").alias("n")).filter("n > 1").drop("n")
    return rows.join(stage(firsts, "buckets"), keys)


def repeated_runs(lines: DataFrame) -> DataFrame:
    """``(pos, length)``: the longest run of lines from ``pos`` on that also begins at an earlier position.

    Prefix doubling sorts suffixes into buckets by their first 1, 2, 4, ... lines.  A bucket is an interval
    of the suffix array whose common prefix is at least that long, and its name is its first position, so a
    position whose bucket has another name has an earlier copy.  Going down the powers again, each position's
    interval is narrowed to the longest prefix that an earlier suffix shares: two equal prefixes put end
    to end name the interval of their joint length.
    """
    level = stage(_named(lines.select("pos", "h1", "h2"), ["h1", "h2"]).select("pos", "name"), "rank-0")
    levels = [level]
    while True:
        step = 1 << (len(levels) - 1)
        ahead = level.select((F.col("pos") - step).alias("pos"), F.col("name").alias("name2"))
        pairs = stage(level.withColumnRenamed("name", "name1").join(ahead, "pos"), "pairs")
        nxt = stage(_named(pairs, ["name1", "name2"]).select("pos", "name"), f"rank-{len(levels)}")
        drop_stage(pairs)
        if not nxt.limit(1).count():
            break
        levels.append(nxt)
        level = nxt
    # reach: a prefix of ``length`` lines known to have an earlier copy, and its interval's name
    reach = None
    for k in range(len(levels) - 1, -1, -1):
        here = levels[k].select("pos", F.col("name").alias("piece"))
        if reach is None:
            reach = stage(here.filter("piece < pos").select("pos", F.lit(1 << k).cast("long").alias("length"), F.col("piece").alias("name")), "reach")
            continue
        # positions that have not begun yet begin here; the others try to grow by 2^k lines
        fresh = here.filter("piece < pos").join(reach, "pos", "left_anti").select("pos", F.lit(1 << k).cast("long").alias("length"), F.col("piece").alias("name"))
        new = stage(_grow(reach, levels[k], 1 << k).unionByName(fresh), "reach")
        drop_stage(reach)
        reach = new
    for level in levels:
        drop_stage(level)
    return reach.select("pos", "length")


def _grow(reach: DataFrame, level: DataFrame, step: int) -> DataFrame:
    """Lengthens prefixes by ``step`` lines where an earlier suffix shares the longer prefix too.

    The interval of the longer prefix is found by (length, name of the prefix, name of the next piece) over all
    suffixes that share the prefix: those that have grown to it, and the first one that names it.
    """
    ends = reach.select("pos", "length", "name", (F.col("pos") + F.col("length")).alias("at"))
    piece = level.select(F.col("pos").alias("at"), F.col("name").alias("piece"))
    tried = stage(ends.join(piece, "at", "left"), "tried")
    # the interval's first suffix is not in ``reach`` at this length (nothing precedes it): it is added once
    first = reach.groupBy("length", "name").agg(F.count("*").alias("_n")).select("length", "name", F.col("name").alias("pos"))
    first = first.withColumn("at", F.col("pos") + F.col("length")).join(piece, "at")
    members = tried.filter("piece is not null").select("length", "name", "pos", "piece").unionByName(first.select("length", "name", "pos", "piece"))
    longer = stage(members.groupBy("length", "name", "piece").agg(F.min("pos").alias("begin"), F.count("*").alias("n")).filter("n > 1").drop("n"), "longer")
    got = tried.join(longer, ["length", "name", "piece"], "left")
    grown = F.col("begin").isNotNull() & (F.col("begin") < F.col("pos"))
    return got.select(
        "pos",
        F.when(grown, F.col("length") + step).otherwise(F.col("length")).alias("length"),
        F.when(grown, F.col("begin")).otherwise(F.col("name")).alias("name"),
    )


def deleted_ranges(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_words: int = MIN_WORDS) -> DataFrame:
    """``(id, ranges, n_deleted)`` of documents that lose lines; ranges are ``(from, to)`` with to exclusive.

    A line goes if some run of lines that holds it, of ``min_words`` words or more in all, has an earlier
    copy (in order of document id and line).  The first copy of every run so stays.
    """
    lines, bits, numbers = line_positions(docs, id_col, text_col)
    doc = F.shiftright("pos", bits)
    w = W.partitionBy("doc").orderBy("pos")
    summed = stage(
        lines.select("pos", "words", doc.alias("doc"))
        .withColumn("before", F.sum("words").over(w.rowsBetween(W.unboundedPreceding, 0)) - F.col("words"))
        .select("doc", "pos", "before", (F.col("before") + F.col("words")).alias("after")),
        "words",
    )
    runs = repeated_runs(lines)
    start = summed.select("pos", "doc", "before")
    end = summed.select(F.col("pos").alias("last"), "after")
    heavy = (
        runs.join(start, "pos")
        .withColumn("last", F.col("pos") + F.col("length") - 1)
        .join(end, "last")
        .filter(F.col("after") - F.col("before") >= min_words)
        .select("doc", (F.col("pos") - F.col("doc") * (1 << bits)).alias("a"), (F.col("last") + 1 - F.col("doc") * (1 << bits)).alias("b"))
    )
    # runs that overlap or touch become one range
    o = W.partitionBy("doc").orderBy("a", "b")
    reach = F.max("b").over(o.rowsBetween(W.unboundedPreceding, -1))
    island = F.sum(F.when(reach.isNull() | (F.col("a") > reach), 1).otherwise(0)).over(o.rowsBetween(W.unboundedPreceding, 0))
    merged = heavy.withColumn("island", island).groupBy("doc", "island").agg(F.min("a").alias("from"), F.max("b").alias("to"))
    out = merged.groupBy(F.col("doc").alias("id")).agg(
        F.array_sort(F.collect_list(F.struct("from", "to"))).alias("ranges"), F.sum(F.col("to") - F.col("from")).alias("n_deleted")
    )
    if numbers is None:
        return out
    return out.withColumnRenamed("id", "number").join(numbers, "number").select("id", "ranges", "n_deleted")


def deduplicate_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_words: int = MIN_WORDS) -> DataFrame:
    """``docs`` with later copies of repeated line runs cut out of the texts, and ``n_lines``, ``n_deleted``.

    NULL texts have no lines and stay NULL; an empty text has one empty line.  Rows that repeat an id are
    copies of one document: their lines are compared once, and all such rows lose the same lines.  Rows
    without an id keep their text.  An empty table gives an empty result.
    """
    cut = stage(deleted_ranges(docs, id_col, text_col, min_words).withColumnRenamed("id", "_id"), "ranges")
    side = F.broadcast(cut) if cut.count() <= BROADCAST_ROWS else cut
    lines = F.split(F.col(text_col), "\n")
    kept = F.filter(lines, lambda x, i: ~F.exists(F.col("ranges"), lambda r: (i >= r["from"]) & (i < r["to"])))
    out = docs.join(side, F.col(id_col) == F.col("_id"), "left")
    return (
        out.withColumn("n_lines", F.coalesce(F.size(lines), F.lit(0)).cast("long"))
        .withColumn(text_col, F.when(F.col("ranges").isNull(), F.col(text_col)).otherwise(F.array_join(kept, "\n")))
        .withColumn("n_deleted", F.coalesce("n_deleted", F.lit(0)).cast("long"))
        .drop("_id", "ranges")
    )

"""Benchmark decontamination: size-partitioned MinHash containment search, in DataFrame functions only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, functions as F

from spanforest.llm.secrets import let
from spanforest.session import stage

#: Largest tables that are broadcast, in rows of at most about 100 bytes; beyond it joins shuffle.
BROADCAST_ROWS = 200_000


def words_of(text: Column) -> Column:
    """Lower-cased runs of letters and digits; what lies between them only separates."""
    return F.filter(F.split(F.lower(F.coalesce(text.cast("string"), F.lit(""))), r"[^\p{L}\p{N}]+"), lambda w: w != "")


def _shingles(words: Column, width: int, make) -> Column:
    """One value per run of ``width`` words; an empty array for shorter texts."""

    def run(w: Column) -> Column:
        at = F.sequence(F.lit(0), F.size(w) - width)
        return F.when(F.size(w) >= width, F.transform(at, lambda i: make(*[F.get(w, i + k) for k in range(width)])))

    return F.coalesce(let(words, run), F.array())


def shingle_hashes(words: Column, width: int) -> Column:
    return _shingles(words, width, F.xxhash64)


def shingle_texts(words: Column, width: int) -> Column:
    return _shingles(words, width, lambda *w: F.concat_ws(" ", *w))


def _small(df: DataFrame, rows: int) -> DataFrame:
    return F.broadcast(df) if rows <= BROADCAST_ROWS else df


def contained_items(
    docs: DataFrame,
    items: DataFrame,
    id_col: str = "doc_id",
    text_col: str = "text",
    item_col: str = "item_id",
    item_text_col: str = "text",
    width: int = 5,
    threshold: float = 0.8,
) -> DataFrame:
    """``(id, item_id, n_shingles, n_contained, containment)`` of test items that documents contain.

    Items are partitioned by size (powers of two of their distinct shingles).  All items of a
    partition get a MinHash sketch of their m smallest shingle hashes, m being one more than the
    number of shingles that an item of that partition may lack.  A document that contains
    ``threshold`` of an item therefore holds at least one sketch value: nothing is missed whatever
    the document's length.  Documents stream their shingle hashes past the sketches; candidate
    pairs are then verified by exact shingle text.

    An item of fewer than ``width`` words is one shingle of all its words; one without words is
    never contained.  NULL texts are empty.  Rows of one id count as one document (or item), whose
    shingles are put together.  Empty tables give an empty result.
    """
    listed = items.select(F.col(item_col).alias("item_id"), words_of(F.col(item_text_col)).alias("w")).filter(F.size("w") > 0)
    kinds = [r[0] for r in listed.select(F.least(F.size("w"), F.lit(width)).alias("k")).distinct().collect()]  # `width` values at most
    spark = docs.sparkSession
    text = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("t"))
    empty = spark.createDataFrame([], "item_id long, k int, shingle string, h long")
    parts = [
        listed.filter(F.least(F.size("w"), F.lit(width)) == k)
        .select("item_id", F.explode(F.arrays_zip(shingle_texts(F.col("w"), k).alias("s"), shingle_hashes(F.col("w"), k).alias("h"))).alias("z"))
        .select("item_id", F.lit(k).alias("k"), F.col("z.s").alias("shingle"), F.col("z.h").alias("h"))
        for k in kinds
    ]
    all_parts = parts[0] if parts else empty
    for p in parts[1:]:
        all_parts = all_parts.unionByName(p)
    shingles = stage(all_parts.distinct(), "item-shingles")
    n_shingles = shingles.count()
    sized = shingles.groupBy("item_id").agg(F.count("*").alias("n"), F.array_sort(F.collect_set(F.struct("h", "k"))).alias("hs"))
    largest = F.pow(F.lit(2), F.floor(F.log2("n")) + 1) - 1
    lack = F.floor(largest * F.lit(1 - threshold) + 1e-9).cast("int")
    sketches = sized.select("item_id", F.explode(F.slice("hs", F.lit(1), lack + 1)).alias("x")).select("item_id", "x.k", "x.h")
    sketch = stage(sketches, "sketches")
    n_sketch = sketch.count()

    hits = None
    for k in kinds:
        stream = text.select("id", F.explode(shingle_hashes(words_of(F.col("t")), k)).alias("h"))
        own = sketch.filter(F.col("k") == k).select("item_id", "h")
        got = stream.join(_small(own, n_sketch), "h").select("id", "item_id")
        hits = got if hits is None else hits.unionByName(got)
    if hits is None:
        hits = text.select("id").limit(0).crossJoin(empty.select("item_id"))
    pairs = stage(hits.distinct(), "pairs")
    ids = stage(pairs.select("id").distinct(), "pair-ids")
    chosen = text.join(_small(ids, ids.count()), "id", "left_semi")
    counts = None
    for k in kinds:
        seen = chosen.select("id", F.explode(F.array_distinct(shingle_texts(words_of(F.col("t")), k))).alias("shingle"))
        own = shingles.filter(F.col("k") == k).select("item_id", "shingle")
        got = seen.join(_small(own, n_shingles), "shingle").select("id", "item_id", "shingle")
        counts = got if counts is None else counts.unionByName(got)
    if counts is None:
        counts = pairs.select("id", "item_id", F.lit("").alias("shingle"))
    # rows of one id may repeat a shingle
    total = counts.distinct().groupBy("id", "item_id").agg(F.count("*").alias("n_contained"))
    n_of = sized.select("item_id", F.col("n").alias("n_shingles"))
    return (
        total.join(pairs, ["id", "item_id"], "left_semi")
        .join(n_of, "item_id")
        .filter(F.col("n_contained") >= F.col("n_shingles") * F.lit(threshold) - 1e-9)
        .select("id", "item_id", "n_shingles", "n_contained", (F.col("n_contained") / F.col("n_shingles")).alias("containment"))
    )


#: DuckDB: containment by exact distinct shingles, without any sketch.
ORACLE = r"""
WITH it AS (SELECT item_id, list_filter(regexp_split_to_array(lower(coalesce(text, '')), '[^\p{L}\p{N}]+'), lambda x: x <> '') AS w FROM benchmark),
it2 AS (SELECT item_id, w, least(len(w), 5) AS k FROM it WHERE len(w) > 0),
ish AS (SELECT DISTINCT item_id, k, unnest(list_transform(range(1, len(w) - k + 2), lambda i: array_to_string(w[i : i + k - 1], ' '))) AS s FROM it2),
n AS (SELECT item_id, count(*) AS n FROM ish GROUP BY item_id),
d AS (SELECT doc_id, list_filter(regexp_split_to_array(lower(coalesce(text, '')), '[^\p{L}\p{N}]+'), lambda x: x <> '') AS w FROM documents),
kk AS (SELECT DISTINCT k FROM it2),
dsh AS (SELECT DISTINCT doc_id, k, unnest(list_transform(range(1, len(w) - k + 2), lambda i: array_to_string(w[i : i + k - 1], ' '))) AS s FROM d, kk WHERE len(w) >= k),
c AS (SELECT doc_id, item_id, count(*) AS c FROM dsh JOIN ish USING (k, s) GROUP BY doc_id, item_id)
SELECT doc_id, item_id, n AS n_shingles, c AS n_contained, c / n AS containment
FROM c JOIN n USING (item_id) WHERE c >= 0.8 * n - 1e-9
"""

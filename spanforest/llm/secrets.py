"""Secret spans and corpus-wide ownership of their values, in DataFrame functions only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, functions as F

from spanforest.session import stage

#: The base patterns, in the order that breaks ties of start.
ASSIGN = r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]{16,}+"  # a run under 20 characters holds no longer match inside it
HEX = r"[0-9a-f]{24,}+"
KINDS = ("assign", "access", "hex", "mixed")
_WORDS = ("password", "passwd", "secret", "token", "apikey", "api_key")
#: Added by the ownership method: long tokens with a digit, an upper and a lower letter.
MIXED = r"[A-Za-z0-9_-]{20,}+"

#: Repositories of one owner up to which a value still looks live; examples are copied to more.
MAX_REPOS = 4
_BLOCK = 256
_SPAN = "array<struct<start:bigint,rank:int,end:bigint,value:string>>"


def let(value: Column, body) -> Column:
    """Binds ``value`` once, so that a lambda below does not evaluate it for every element."""
    return F.element_at(F.transform(F.array(value), body), 1)


def _sum(a: Column) -> Column:
    return F.aggregate(a, F.lit(0).cast("long"), lambda x, y: x + y)


def _spans(text: Column, pattern: str, rank: int, group: int, keep, present: Column) -> Column:
    """Code-point spans of all leftmost matches, from the lengths of matches and of what lies between.

    Offsets are prefix sums in blocks: O(n * (256 + n / 256)) work for n matches of a text.
    """
    p = F.lit(pattern)

    def build(s: Column) -> Column:
        found, value, gaps = s["found"], s["value"], s["gaps"]
        steps = F.transform(found, lambda m, i: (F.length(m) + F.length(F.get(gaps, i))).cast("long"))

        def place(z: Column) -> Column:
            sums = F.transform(
                F.sequence(F.lit(0), F.floor((F.size(z) - 1) / _BLOCK).cast("int")),
                lambda b: _sum(F.slice(z, (b * _BLOCK + 1).cast("int"), F.lit(_BLOCK))),
            )
            return let(sums, lambda q: F.transform(found, lambda m, i: F.struct(
                (_sum(F.slice(q, F.lit(1), F.floor(i / _BLOCK).cast("int")))
                 + _sum(F.slice(z, (F.floor(i / _BLOCK) * _BLOCK + 1).cast("int"), (i % _BLOCK).cast("int")))
                 + F.length(F.get(gaps, i))).alias("start"),
                F.length(m).cast("long").alias("len"),
                F.get(value, i).alias("value"),
            )))

        spans = let(steps, place)
        good = F.filter(spans, keep)
        return F.transform(good, lambda x: F.struct(
            x["start"].alias("start"), F.lit(rank).alias("rank"), (x["start"] + x["len"]).alias("end"), x["value"].alias("value")))

    parts = F.struct(
        F.regexp_extract_all(text, p, F.lit(0)).alias("found"),
        F.regexp_extract_all(text, p, F.lit(group)).alias("value"),
        F.split(text, pattern, -1).alias("gaps"),
    )
    made = let(parts, lambda s: F.when(F.size(s["found"]) > 0, build(s)))
    return F.coalesce(F.when(present, made), F.array()).cast(_SPAN)


def candidates(text: Column) -> Column:
    """All base spans and further ``mixed`` candidates of one text, as an array of structs."""
    low = F.lower(text)
    named = F.lit(False)
    for w in _WORDS:
        named = named | F.contains(low, F.lit(w))
    ok = lambda n: (lambda x: F.length(x["value"]) >= n)
    mixed = lambda x: x["value"].rlike("[0-9]") & x["value"].rlike("[A-Z]") & x["value"].rlike("[a-z]")
    return F.concat(
        _spans(text, ASSIGN, 0, 2, ok(6), named),
        _spans(text, ACCESS, 1, 0, ok(20), F.contains(text, F.lit("AKIA"))),
        _spans(text, HEX, 2, 0, ok(24), text.rlike(HEX)),
        _spans(text, MIXED, 3, 0, mixed, text.rlike(MIXED)),
    )


def _digest_text(spans: Column) -> Column:
    kinds = F.array(*[F.lit(k) for k in KINDS])
    return F.array_join(
        F.transform(F.array_sort(spans), lambda x: F.concat_ws(":", F.get(kinds, x["rank"]), x["start"], x["end"])), ","
    )


def secret_spans(
    docs: DataFrame,
    id_col: str = "doc_id",
    text_col: str = "text",
    owner_col: str = "source",
    repo_col: str = "doc_id",
    max_owners: int = 1,
    max_repos: int = MAX_REPOS,
) -> DataFrame:
    """Secrets per document, with how many owners and repositories hold each value.

    Returns ``(id, n_assign, n_access, n_hex, base_sha256, spans, n_live, n_copied)``.  Base spans are
    always kept.  Values of all candidates are hashed and counted over the whole corpus by distinct
    repositories and owners (a distinct with partial aggregation, then two counts, so a value that
    a third of all rows hold is never gathered).  A value of at most ``max_owners`` owners and
    ``max_repos`` repositories counts as live-looking: its ``mixed`` spans are added.  A value of more
    owners or repositories is a copied example.  A NULL owner or repository counts as one of its own.

    NULL text counts as empty.  Rows that repeat id and text repeat the result.  An empty table
    gives an empty result.  Only the columns named by the parameters are read.
    """
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    found = docs.select(
        F.col(id_col).alias("id"),
        F.col(owner_col).cast("string").alias("owner"),
        F.col(repo_col).cast("string").alias("repo"),
        F.xxhash64(text).alias("h1"),
        candidates(text).alias("spans"),
    )
    hashed = found.withColumn(
        "spans",
        F.transform("spans", lambda x: F.struct(x["start"].alias("start"), x["rank"].alias("rank"), x["end"].alias("end"), F.sha2(x["value"], 256).alias("value"))),
    )
    held = stage(hashed, "secrets")
    rows = held.filter(F.size("spans") > 0).select("id", "owner", "repo", "h1", F.explode("spans").alias("s"))
    owned = (
        rows.select(F.col("s.value").alias("value"), "owner", "repo")
        .distinct()
        .groupBy("value", "owner")
        .agg(F.count("*").alias("repos"))
        .groupBy("value")
        .agg(F.count("*").alias("owners"), F.sum("repos").alias("repos"))
    )
    live = stage(owned.filter((F.col("owners") <= max_owners) & (F.col("repos") <= max_repos)).select("value"), "live")
    marks = (
        rows.select("id", "h1", F.col("s.value").alias("value"))
        .distinct()
        .join(live, "value")
        .groupBy("id", "h1")
        .agg(F.collect_set("value").alias("live"))
        .select(F.col("id").alias("id2"), F.col("h1").alias("h2"), "live")
    )
    some = held.filter(F.size("spans") > 0).join(marks, F.col("id").eqNullSafe(F.col("id2")) & (F.col("h1") == F.col("h2")), "left")
    none = held.filter(F.size("spans") == 0)
    cols = lambda d, l: d.select("id", "spans", l.alias("live"))
    both = cols(some, F.coalesce("live", F.array().cast("array<string>"))).unionByName(
        cols(none, F.array().cast("array<string>"))
    )
    base = F.filter("spans", lambda x: x["rank"] < 3)
    kept = F.filter("spans", lambda x: (x["rank"] < 3) | F.array_contains(F.col("live"), x["value"]))
    n = lambda r: F.size(F.filter("spans", lambda x: x["rank"] == r)).cast("long")
    return both.select(
        "id",
        n(0).alias("n_assign"),
        n(1).alias("n_access"),
        n(2).alias("n_hex"),
        F.sha2(_digest_text(base), 256).alias("base_sha256"),
        _digest_text(kept).alias("spans"),
        F.size(F.filter("spans", lambda x: F.array_contains(F.col("live"), x["value"]))).cast("long").alias("n_live"),
        F.size(F.filter("spans", lambda x: ~F.array_contains(F.col("live"), x["value"]))).cast("long").alias("n_copied"),
    )

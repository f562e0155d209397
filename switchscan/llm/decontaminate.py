"""Benchmark decontamination by a prefix-filtered set join.

An item's windows (13 consecutive words, or the whole of a shorter item) are
sets of shingles, each shingle tied to its offset. Every document is scanned
once: its shingles are joined with the benchmark's, and only matches are kept.
Their counts order the shingles by rarity in the corpus. A window must be
contained whole, so its necessary prefix is one token, the rarest: a match of
that token gives a candidate start, which the document's length and the match's
position bound. A candidate holds if the run of matched shingles around it
carries all the window's shingles in their places, which is the exact window.

Only DataFrame functions are used. Benchmark tables are broadcast when they
have at most ``BROADCAST_ROWS`` rows; larger ones are joined by shuffle.

Defined results: null or wordless text has 0 words and no hits; wordless items
have no windows; items that repeat count by their ids; repeated rows each get a
row; null ids are kept (a null item id is left out of the digest); empty tables
give no rows, an empty benchmark no hits.
"""

from __future__ import annotations

import string

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from switchscan.llm.storage import materialize

BETWEEN = "[\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+"
WINDOW = 13
SHINGLE = 3
BROADCAST_ROWS = 200_000


def words_of(text: Column) -> Column:
    """Words after lower-casing A to Z alone: what stands between separators."""
    t = F.coalesce(text, F.lit(""))
    low = F.when(F.octet_length(t) == F.char_length(t), F.lower(t)).otherwise(F.translate(t, string.ascii_uppercase, string.ascii_lowercase))
    return F.array_remove(F.split(low, BETWEEN), "")


def _grams(words: Column, n: int) -> Column:
    """The n-word shingles in order, as strings."""
    last = F.size(words) - n
    parts = lambda i: [F.get(words, i + k) for k in range(n)]
    return F.when(last >= 0, F.transform(F.sequence(F.lit(0), last), lambda i: F.concat_ws(" ", *parts(i)))).otherwise(F.array().cast("array<string>"))


def _small(df: DataFrame, rows: int) -> DataFrame:
    return F.broadcast(df) if rows <= BROADCAST_ROWS else df


def find_contamination(docs: DataFrame, benchmark: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text") -> DataFrame:
    """One row a document: doc_id, n_words, n_hit, n_items, items_sha256, contaminated, text_hash."""
    items = benchmark.select(F.col(item_col).cast("string").alias("item"), words_of(F.col(item_text)).alias("w")).where(F.size("w") > 0)
    size = F.least(F.size("w"), F.lit(WINDOW))
    windows = items.select("item", size.alias("len"), "w", F.explode(F.sequence(F.lit(0), F.size("w") - size)).alias("s")).select("item", "len", F.slice("w", F.col("s") + 1, F.col("len")).alias("w"))
    windows = windows.select("item", F.col("len").cast("int"), F.array_join("w", " ").alias("phrase"), "w")
    phrases = windows.select("phrase", "len", "w").distinct()
    phrases = materialize(phrases.select(F.monotonically_increasing_id().alias("wid"), "phrase", "len", "w", F.least(F.col("len"), F.lit(SHINGLE)).alias("n")), "decon-windows")
    spark = docs.sparkSession
    lengths = sorted(r.n for r in phrases.select("n").distinct().collect())  # 1, 2 and 3 at most
    by_n = [phrases.where(F.col("n") == n).select("wid", "len", "n", F.posexplode(_grams(F.col("w"), n)).alias("off", "g")) for n in lengths]
    if by_n:
        tokens = by_n[0]
        for more in by_n[1:]:
            tokens = tokens.unionByName(more)
    else:
        tokens = phrases.select("wid", "len", "n", F.lit(0).alias("off"), F.lit("").alias("g")).limit(0)
    tokens = materialize(tokens, "decon-tokens")
    shingles = tokens.select("g", "n").distinct().select("g", "n", F.monotonically_increasing_id().alias("sid"))
    shingles = materialize(shingles, "decon-shingles")
    n_shingles = shingles.count()

    scanned = docs.select(F.monotonically_increasing_id().alias("rid"), F.col(id_col).alias("doc_id"), F.xxhash64(F.col(text_col)).alias("text_hash"), words_of(F.col(text_col)).alias("w0"))
    ahead = [F.slice("w0", k + 1, F.greatest(F.size("w0"), F.lit(1))).alias(f"w{k}") for k in range(1, SHINGLE)]
    keep = ["rid", "doc_id", "text_hash"]
    scanned = scanned.select(*keep, F.size("w0").alias("n_words"), "w0", *ahead)
    rows = scanned.select(*keep, "n_words", F.posexplode_outer(F.arrays_zip(*[f"w{k}" for k in range(SHINGLE)])).alias("pos", "z"))
    grams = [F.concat_ws(" ", *[F.col(f"z.w{k}") for k in range(n)]).alias(f"g{n}") for n in lengths]
    whole = [F.col(f"z.w{n - 1}").isNotNull() for n in lengths]
    rows = rows.select(*keep, "n_words", "pos", *[F.when(w, g).alias(f"g{n}") for n, g, w in zip(lengths, grams, whole)])
    sids = [F.col(f"sid{n}") for n in lengths]
    if n_shingles <= BROADCAST_ROWS:  # one scan looks all lengths up
        met = rows
        for n in lengths:
            met = met.join(F.broadcast(shingles.where(F.col("n") == n).select(F.col("g").alias(f"g{n}"), F.col("sid").alias(f"sid{n}"))), f"g{n}", "left")
        told = F.coalesce(*sids).isNotNull() if sids else F.lit(False)
        met = met.where(told | F.col("pos").isNull() | (F.col("pos") == 0)).select(*keep, "n_words", "pos", *sids)
    else:
        met = rows.where("pos is null or pos = 0").select(*keep, "n_words", "pos", *[F.lit(None).cast("long").alias(f"sid{n}") for n in lengths])
        for n in lengths:
            some = rows.join(shingles.where(F.col("n") == n).select(F.col("g").alias(f"g{n}"), "sid"), f"g{n}")
            met = met.unionByName(some.select(*keep, "n_words", "pos", *[(F.col("sid") if k == n else F.lit(None).cast("long")).alias(f"sid{k}") for k in lengths]))
    matches = materialize(met, "decon-matches")
    every = matches.where("pos is null or pos = 0").select("rid", "doc_id", "text_hash", "n_words").distinct()
    found = spark.range(0).select(F.col("id").alias("rid"), F.lit(0).alias("n_words"), F.lit(0).alias("pos"), F.lit(0).alias("n"), F.col("id").alias("sid"))
    for n in lengths:
        found = found.unionByName(matches.where(F.col(f"sid{n}").isNotNull()).select("rid", "n_words", "pos", F.lit(n).alias("n"), F.col(f"sid{n}").alias("sid")))

    # runs of consecutive matches in a document
    run = F.col("pos") - F.row_number().over(W.partitionBy("rid", "n").orderBy("pos"))
    found = found.withColumn("run", run)
    runs = found.groupBy("rid", "n", "run").agg(F.min("pos").alias("first"), F.transform(F.sort_array(F.collect_list(F.struct("pos", "sid"))), lambda x: x["sid"]).alias("sids"))

    seen = found.groupBy("sid").agg(F.count("*").alias("df"))
    rated = tokens.join(_small(shingles, n_shingles), ["g", "n"]).join(seen, "sid", "left")
    order = F.struct(F.coalesce("df", F.lit(0)).alias("df"), "off", "sid")
    prefix = rated.groupBy("wid", "len", "n").agg(F.min(order).alias("rare"), F.transform(F.sort_array(F.collect_list(F.struct("off", "sid"))), lambda x: x["sid"]).alias("want"))
    prefix = materialize(prefix.where("rare.df > 0").select("wid", "len", "n", "want", F.col("rare.off").alias("off"), F.col("rare.sid").alias("sid")), "decon-prefix")
    n_prefix = prefix.count()

    start = F.col("pos") - F.col("off")
    candidates = found.join(_small(prefix, n_prefix), ["sid", "n"]).where((start >= 0) & (start + F.col("len") <= F.col("n_words"))).select("rid", "n", "run", "wid", "len", "want", start.alias("start"))
    verified = candidates.join(runs, ["rid", "n", "run"]).where((F.col("start") >= F.col("first")) & (F.slice("sids", F.greatest(F.col("start") - F.col("first") + 1, F.lit(1)), F.size("want")) == F.col("want")))
    verified = materialize(verified.select("rid", "wid", "start", "len"), "decon-hits")

    reach = W.partitionBy("rid").orderBy("start").rowsBetween(W.unboundedPreceding, -1)
    end = F.col("start") + F.col("len")
    spans = verified.groupBy("rid", "start").agg(F.max("len").alias("len"))
    fresh = spans.withColumn("before", F.coalesce(F.max(end).over(reach), F.lit(0))).select("rid", F.greatest(end - F.greatest(F.col("start"), F.col("before")), F.lit(0)).alias("fresh"))
    hits = fresh.groupBy("rid").agg(F.sum("fresh").alias("n_hit"))
    owners = windows.join(phrases.select("wid", "phrase"), "phrase").select("wid", "item").distinct()
    named = verified.select("rid", "wid").distinct().join(owners, "wid").groupBy("rid").agg(F.sort_array(F.collect_set("item")).alias("items"))
    out = every.join(hits, "rid", "left").join(named, "rid", "left")
    items_list = F.coalesce("items", F.array().cast("array<string>"))
    n_hit = F.coalesce("n_hit", F.lit(0)).cast("long")
    return out.select(
        "doc_id", F.col("n_words").cast("long"), n_hit.alias("n_hit"), F.size(items_list).cast("long").alias("n_items"),
        F.sha2(F.array_join(items_list, ","), 256).alias("items_sha256"), ((n_hit > 0) & (20 * n_hit >= F.col("n_words"))).alias("contaminated"), "text_hash",
    )


_WORDS = f"regexp_extract_all(translate(coalesce(text, ''), '{string.ascii_uppercase}', '{string.ascii_lowercase}'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+')"
ORACLE = f"""
WITH d AS (SELECT doc_id, {_WORDS} AS w FROM documents),
b AS (SELECT item_id, w, least(len(w), {WINDOW}) AS l FROM (SELECT item_id, {_WORDS} AS w FROM benchmark) WHERE len(w) > 0),
win AS (SELECT DISTINCT item_id, l, array_to_string(w[s:s + l - 1], ' ') AS g
        FROM (SELECT item_id, l, w, unnest(generate_series(1, len(w) - l + 1)) AS s FROM b)),
lens AS (SELECT DISTINCT l FROM win),
grams AS (SELECT doc_id, l, s, array_to_string(w[s:s + l - 1], ' ') AS g
          FROM (SELECT doc_id, w, l, unnest(generate_series(1, len(w) - l + 1)) AS s FROM d, lens WHERE len(w) >= l)),
occ AS (SELECT doc_id, s, l, item_id FROM grams JOIN win USING (l, g)),
hit AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(generate_series(s, s + l - 1)) AS p FROM occ) GROUP BY doc_id),
own AS (SELECT doc_id, count(*) AS n_items, string_agg(i, ',' ORDER BY i) AS items
        FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS i FROM occ) GROUP BY doc_id)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items,
       sha256(coalesce(items, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(w) AS contaminated
FROM d LEFT JOIN hit USING (doc_id) LEFT JOIN own USING (doc_id)
"""

"""Sharding by histogram sort.

Rows are ordered by (hash of the text, id), so equal texts lie together. The
39 splitters of 40 shards are found by counting: candidate keys cut the open
interval of each splitter, exact bytes below each candidate are summed over all
partitions, and the interval that holds the wanted byte count is cut again.
A splitter is done when a boundary between two keys is near enough. Groups of
equal texts stay whole where a boundary beside them is within tolerance; else
the group is cut by id. Rows move once, to their final place.

The driver holds at most ``shards * PROBES`` counts at a time, whatever the
input's size. Only DataFrame functions are used.

Defined results: null text has no bytes (size 16, crc 0); rows that repeat text
and id are kept, each with a slot of its own, in no defined order among them; a
null id sorts before all others; an empty table gives no rows; fewer rows than
shards leave shards empty; with ``keep_text`` columns of the input that are named
like one made here (``doc_id`` among them) are given back as ``doc_id_``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from switchscan.llm.storage import materialize, unpacked, whole_row

PROBES = 512
ROW_BYTES = 16
RUN_ROWS = 500_000
#: Hash values are kept in 62 bits, so differences never overflow.
HASH_MAX = (1 << 62) - 1
ID_MAX = (1 << 63) - 1


def text_key(text: Column) -> Column:
    return F.xxhash64(F.coalesce(text, F.lit(""))).bitwiseAND(F.lit(HASH_MAX))


def row_key(id_col: Column) -> Column:
    """Ids in their own order, null first."""
    return F.coalesce(id_col.cast("long"), F.lit(-(1 << 63)))


def row_bytes(text: Column) -> Column:
    return (F.coalesce(F.octet_length(text), F.lit(0)) + ROW_BYTES).cast("long")


def _probe(keys: DataFrame, column: str, spans: list[tuple], fixed: str | None) -> dict[int, list[tuple]]:
    """Exact bytes by cell of each span (index, lo, hi, fixed value): {index: [(cell, least key, greatest key, bytes, rows)]}.

    ``fixed`` is the column that must equal the span's fixed value. Spans are
    disjoint; each is cut into PROBES cells.
    """
    cell = which = F.lit(None).cast("int")
    for i, lo, hi, value in spans:
        inside = F.col(column).between(F.lit(lo), F.lit(hi))
        if fixed:
            inside = inside & (F.col(fixed) == F.lit(value))
        width = (hi - lo) // PROBES + 1
        k = F.col(column)
        # whole-number differences wherever they fit: cells then follow the keys' order exactly
        off = (k - F.lit(lo)).cast("double") if hi - lo < 1 << 63 else k.cast("double") - float(lo)
        which = F.when(inside, F.lit(i)).otherwise(which)
        cell = F.when(inside, F.floor(off / float(width)).cast("int")).otherwise(cell)
    counted = keys.select(which.alias("which"), cell.alias("cell"), F.col(column).alias("k"), "size").where("which is not null")
    rows = counted.groupBy("which", "cell").agg(F.min("k"), F.max("k"), F.sum("size"), F.count("*")).collect()
    out: dict[int, list[tuple]] = {}
    for r in sorted(rows, key=lambda r: (r[0], r[1])):
        out.setdefault(r[0], []).append((r[1], int(r[2]), int(r[3]), int(r[4]), int(r[5])))
    return out


def _refine(keys: DataFrame, column: str, open_: dict[int, tuple], near: float, fixed: str | None) -> tuple[dict[int, int], dict[int, tuple]]:
    """Refine splitters {j: (lo, hi, bytes below lo, wanted bytes, fixed value)} until each falls on a key.

    Returns {j: greatest key on the left side} and, for those whose nearest
    boundary is further than ``near`` bytes, {j: (key that straddles, bytes below it, wanted, next lower key, bytes of that key)}.
    """
    done: dict[int, int] = {}
    stuck: dict[int, tuple] = {}
    while open_:
        spans = sorted({(lo, hi, value) for lo, hi, _, _, value in open_.values()}, key=str)
        index = {s: i for i, s in enumerate(spans)}
        cells = _probe(keys, column, [(i, lo, hi, value) for (lo, hi, value), i in index.items()], fixed)
        following: dict[int, tuple] = {}
        for j, (lo, hi, below, want, value) in open_.items():
            upto, left = below, lo - 1
            for _, least, greatest, size, _rows in cells[index[lo, hi, value]]:
                if upto + size >= want:
                    if want - upto <= min(near, upto + size - want):
                        done[j] = left
                    elif upto + size - want <= near:
                        done[j] = greatest
                    elif least == greatest:
                        stuck[j] = (least, upto, want, left, size)
                    else:
                        following[j] = (least, greatest, upto, want, value)
                    break
                upto, left = upto + size, greatest
            else:
                done[j] = hi
        open_ = following
    return done, stuck


def find_splitters(keys: DataFrame, shards: int, tolerance: float) -> list[tuple[int, int]]:
    """``shards - 1`` pairs (h, r): a row belongs right of the splitter when (h, r) of the row is greater."""
    total, rows = keys.agg(F.sum("size"), F.count("*")).first()
    if not rows:
        return []
    near = tolerance * total / shards
    want = {j: total * j / shards for j in range(1, shards)}
    done, stuck = _refine(keys, "h", {j: (0, HASH_MAX, 0, w, None) for j, w in want.items()}, near, None)
    out = {j: (h, ID_MAX) for j, h in done.items()}
    if stuck:
        heavy = keys.where(F.col("h").isin(sorted({x[0] for x in stuck.values()})))
        ids, rows_ = _refine(heavy, "r", {j: (-(1 << 63), ID_MAX, upto, w, h) for j, (h, upto, w, _, _) in stuck.items()}, 0, "h")
        for j, r in ids.items():
            out[j] = (stuck[j][0], r)
        for j, (r, upto, w, left, size) in rows_.items():  # the row that straddles goes where its larger half lies
            out[j] = (stuck[j][0], r if w - upto >= size / 2 else left)
    # left of all ids of a hash value is right of the value before it
    return [(h, r) if r >= -(1 << 63) else (h - 1, ID_MAX) for _, (h, r) in sorted(out.items())]


def shard_of(splitters: list[tuple[int, int]], h: Column, r: Column) -> Column:
    """Splitters left of the row, by halving, so a row costs few comparisons."""

    def between(lo: int, hi: int) -> Column:
        if lo == hi:
            return F.lit(lo)
        mid = (lo + hi) // 2
        sh, sr = splitters[mid]
        right = h > F.lit(sh) if sr == ID_MAX else (h > F.lit(sh)) | ((h == F.lit(sh)) & (r > F.lit(sr)))
        return F.when(right, between(mid + 1, hi)).otherwise(between(lo, mid))

    return between(0, len(splitters)).cast("int")


def shard_rows(
    docs: DataFrame, *, shards: int = 40, id_col: str = "doc_id", text_col: str = "text", tolerance: float = 0.01, keep_text: bool = False
) -> DataFrame:
    """Every row with its shard and its slot (0, 1, 2, ... in each shard); with ``keep_text`` the input's columns too.

    Slots follow runs: a run is a part of a shard that one task can sort, a
    range of hash values, and where one text fills more than that, a part of its
    rows by hashed id. Runs are counted first, so slots are gapless without
    gathering a shard. There is about one run for each ``RUN_ROWS`` rows and shard.
    """
    made = ("doc_id", "size", "text_crc32", "law", "shard", "slot", "grown_shard")
    text = F.coalesce(F.col(text_col), F.lit(""))
    placing = [
        F.col(id_col).alias("doc_id"), row_bytes(F.col(text_col)).alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"),
        text_key(F.col(text_col)).alias("h"), row_key(F.col(id_col)).alias("r"),
    ]
    keys = materialize(docs.select(*placing), "shard-keys")
    splitters = find_splitters(keys, shards, tolerance)
    run_bits = min(max(keys.count() // RUN_ROWS, 0).bit_length(), 24)
    h_run = F.shiftright(F.col("h"), 62 - run_bits).cast("int") if run_bits else F.lit(0)
    shard = shard_of(splitters, F.col("h"), F.col("r"))
    placed = keys.select(shard.alias("shard"), h_run.alias("h_run"), "r")
    wide = placed.groupBy("shard", "h_run").agg(F.count("*").alias("n")).where(F.col("n") > 2 * RUN_ROWS)
    # at most one row for each 2 * RUN_ROWS rows of the input
    wide = materialize(wide.select("shard", "h_run", F.ceil(F.col("n") / RUN_ROWS).cast("int").alias("cuts")), "shard-wide")
    r_run = F.when(F.col("cuts").isNull(), 0).otherwise(F.pmod(F.xxhash64("r"), F.col("cuts")).cast("int"))

    def in_runs(rows: DataFrame) -> DataFrame:
        return rows.join(wide, ["shard", "h_run"], "left").withColumn("r_run", r_run).drop("cuts")

    runs = in_runs(placed).groupBy("shard", "h_run", "r_run").agg(F.count("*").alias("n"))
    before = W.partitionBy("shard").orderBy("h_run", "r_run").rowsBetween(W.unboundedPreceding, -1)
    offsets = materialize(runs.select("shard", "h_run", "r_run", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("first")), "shard-runs")
    source = docs.select(*placing, whole_row(docs).alias("row")) if keep_text else keys
    out = in_runs(source.withColumn("shard", shard).withColumn("h_run", h_run)).join(offsets, ["shard", "h_run", "r_run"])
    inside = W.partitionBy("shard", "h_run", "r_run").orderBy("h", "r", "doc_id", "size")
    out = out.withColumn("slot", (F.col("first") + F.row_number().over(inside) - 1).cast("long"))
    out = out.withColumn("law", F.lit("bytes")).withColumn("grown_shard", F.lit(None).cast("int"))
    own = [c for c in made if not keep_text or c != "text_crc32"]
    return out.select(*own, *(unpacked(out, "row", tuple(own)) if keep_text else []))


def write_shards(sharded: DataFrame, path: str) -> None:
    """One folder a shard, rows in slot order within each file; frequent shards spread over several tasks."""
    sharded.repartition("shard", F.floor(F.col("slot") / 100_000)).sortWithinPartitions("shard", "slot").write.partitionBy("shard").parquet(path)

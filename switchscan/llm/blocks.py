"""From shared keys to bounded meetings of classes, without lists of pairs.

Classes that share a key (a prefix token, a hash bucket) are candidates. The
components of that graph are cut into blocks of bounded size, and two blocks
meet only if some key is shared across them, so every pair that shares a key
meets exactly once.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from switchscan.llm.components import components
from switchscan.llm.storage import materialize, release

#: Tokens of at most so many classes are taken pair by pair.
FEW = 16


def _chains(batches: Iterator[pa.RecordBatch], widest: float) -> Iterator[pa.RecordBatch]:
    """Rows sorted by (token, n, class) to (token, class, head) of chains of several classes.

    A chain is a run of one token in which no n is more than ``widest`` times the
    one before: classes further apart in size are not linked through a token.
    The head is a chain's first class, its token is remade from the head's n.
    """
    token = head = last = None
    last_n = head_n = 0
    alone = False
    for batch in batches:
        t, c, n = (np.asarray(batch.column(i)) for i in range(3))
        if len(t) == 0:
            continue
        new = np.ones(len(t), bool)
        new[1:] = (t[1:] != t[:-1]) | (c[1:] != c[:-1])
        new[0] = token is None or t[0] != token or c[0] != last
        t, c, n = t[new], c[new], n[new]
        if len(t) == 0:
            continue
        first = np.ones(len(t), bool)
        first[1:] = (t[1:] != t[:-1]) | (n[1:] > widest * n[:-1])
        first[0] = token is None or t[0] != token or n[0] > widest * last_n
        start = np.maximum.accumulate(np.where(first, np.arange(len(t)), -1))
        from_before = start < 0
        heads = np.where(from_before, head if head is not None else 0, c[np.maximum(start, 0)])
        head_ns = np.where(from_before, head_n, n[np.maximum(start, 0)])
        keep = ~first | np.append(~first[1:], False)  # the next row is of the same chain
        pre = [[x] if alone and not first[0] else [] for x in (token, head, head_n)]
        token, last, last_n, head, head_n, alone = int(t[-1]), int(c[-1]), int(n[-1]), int(heads[-1]), int(head_ns[-1]), bool(first[-1])
        pre_t, pre_c, pre_n = (np.asarray(x, np.int64) for x in pre)
        tokens, sizes = np.concatenate((pre_t, t[keep])), np.concatenate((pre_n, head_ns[keep]))
        remade = tokens.view(np.uint64) ^ (sizes.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))
        yield pa.RecordBatch.from_pydict({"token": remade.view(np.int64), "cls": np.concatenate((pre_c, c[keep])), "head": np.concatenate((pre_c, heads[keep]))})


def shared_keys(keys: DataFrame, name: str, widest: float = 1.0) -> DataFrame:
    """(token, cls, n) to (token, cls, head) of the tokens that several classes have; repeated rows count once.

    Classes whose n differ by more than the factor ``widest`` never link.
    """
    parts = int(keys.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    ordered = keys.select("token", "cls", "n").repartition(parts, "token").sortWithinPartitions("token", "n", "cls")
    return materialize(ordered.mapInArrow(lambda batches: _chains(batches, widest), "token long, cls long, head long"), f"{name}-shared")


def stars(shared: DataFrame) -> DataFrame:
    """Edges from every class of a token to the first."""
    return shared.where("cls <> head").select(F.col("cls").alias("u"), F.col("head").alias("v"))


def tested_edges(shared: DataFrame, sketches: DataFrame, may_link: Callable[[bytes, bytes], bool], name: str, few: int = FEW, common: int = 1) -> DataFrame:
    """Edges as of ``stars``, but tokens of at most ``few`` classes give those pairs alone that share ``common`` of them and whose sketches allow a link.

    ``sketches`` has cls and sketch (a class without one is not tested); ``may_link``
    must never reject a true link, and linked classes must share ``common`` tokens.
    At most few ** 2 / 2 pairs come from a token; chance neighbours end here.
    """
    sizes = shared.groupBy("token").agg(F.count("*").alias("size"))
    sized = shared.join(sizes, "token")
    small = sized.where(F.col("size") <= few)
    pairs = small.select("token", F.col("cls").alias("u")).join(small.select("token", F.col("cls").alias("v")), "token").where("u < v")
    pairs = pairs.groupBy("u", "v").agg(F.count("*").alias("shared")).where(F.col("shared") >= common).select("u", "v")
    left = sketches.select(F.col("cls").alias("u"), F.col("sketch").alias("a"))
    right = sketches.select(F.col("cls").alias("v"), F.col("sketch").alias("b"))

    def test(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            good = [may_link(a, b) for a, b in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist())]
            yield batch.select(["u", "v"]).filter(pa.array(good, pa.bool_()))

    tested = pairs.join(left, "u", "left").join(right, "v", "left").select("u", "v", "a", "b").mapInArrow(test, "u long, v long")
    return materialize(tested.unionByName(stars(sized.where(F.col("size") > few))), f"{name}-edges")


def meetings(shared: DataFrame, classes: DataFrame, name: str, *, most_docs: int, most_weight: int, step: Column | None = None, edges: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    """Rows (unit, side, + the columns of ``classes``) of all meetings, and the classes that take part (a table to be released when the rows are done with).

    ``classes`` has cls and n (its weight). A component that fits is one unit of
    side 0 alone; larger ones are cut by ``step`` (classes more than one step
    apart never link), then by hash.
    """
    columns = classes.columns
    candidates = components(stars(shared) if edges is None else edges)
    members = candidates.select(F.col("node").alias("cls"), F.col("component").alias("comp")).join(classes, "cls").withColumn("step", F.lit(0) if step is None else step)
    sized = materialize(members, f"{name}-members")
    totals = sized.groupBy("comp", "step").agg(F.count("*").alias("docs"), F.sum("n").alias("weight"))
    whole = totals.groupBy("comp").agg(F.sum("docs").alias("all_docs"), F.sum("weight").alias("all_weight"))
    fits = (F.col("all_docs") <= most_docs) & (F.col("all_weight") <= most_weight)
    cuts = totals.join(whole, "comp").select("comp", "step", fits.alias("fits"), F.greatest(F.ceil(F.col("docs") / most_docs), F.ceil(F.col("weight") / most_weight)).alias("cuts"))
    piece = F.when(F.col("fits"), F.lit(0)).otherwise(F.pmod(F.xxhash64("cls"), F.col("cuts")))
    placed = materialize(sized.join(cuts, ["comp", "step"]).withColumn("piece", piece).drop("cuts"), f"{name}-blocks")
    release(sized)
    alone = placed.where("fits").select(F.concat_ws("/", "comp").alias("unit"), F.lit(0).alias("side"), *columns)
    cut = placed.where("not fits").withColumn("block", F.concat_ws("/", "comp", "step", "piece"))
    lists = shared.join(cut.select("cls", "comp", "block", "step"), "cls").select("token", "comp", "block", "step").distinct()
    right = lists.select("token", "comp", F.col("block").alias("other"), F.col("step").alias("other_step"))
    meets = lists.join(right, ["token", "comp"]).where((F.col("block") <= F.col("other")) & (F.abs(F.col("step") - F.col("other_step")) <= 1)).select("block", "other").distinct()
    meets = materialize(meets, f"{name}-meetings")
    unit = F.concat_ws("|", "block", "other").alias("unit")
    left_rows = meets.join(cut, "block").select(unit, F.lit(0).alias("side"), *columns)
    right_rows = meets.where("block <> other").join(cut.select(F.col("block").alias("other"), *columns), "other").select(unit, F.lit(1).alias("side"), *columns)
    return alone.unionByName(left_rows).unionByName(right_rows), placed


def streamed_groups(batches: Iterator[pa.RecordBatch], key: str) -> Iterator[dict[str, list]]:
    """Groups of rows sorted by ``key``, one in memory at a time."""
    now, held = None, {}
    for batch in batches:
        columns = {name: batch.column(name).to_pylist() for name in batch.schema.names}
        for i, k in enumerate(columns[key]):
            if k != now:
                if now is not None:
                    yield held
                now, held = k, {name: [] for name in columns}
            for name, values in columns.items():
                held[name].append(values[i])
    if now is not None:
        yield held

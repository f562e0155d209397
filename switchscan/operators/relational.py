"""The detector as table rows and array expressions: a row for each segment of at most max_w2 + 1 windows.

A second way to the same outputs, for tests. Windows lie in blocks, in which each
one meets the ``max_w2`` before it; segments whose windows are all near each other
hold one cluster at most and are left out, the others are clustered where they are
made. Only windows and segments that show an event are written.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from switchscan.config import DetectorConfig
from switchscan.sources.scratch import materialize

#: Windows of a block, and of a chunk that is walked by one task.
BLOCK = 2_000


def numbered(features: DataFrame) -> DataFrame:
    """The windows with a feature, with their positions ``o`` counted per meter."""
    own = features.where("p is not null").withColumn("part", F.expr(f"w div {BLOCK}"))
    upto = W.partitionBy("meter_id").orderBy("part").rowsBetween(W.unboundedPreceding, W.currentRow)
    held = own.groupBy("meter_id", "part").agg(F.count("*").alias("held")).withColumn("earlier", F.sum("held").over(upto) - F.col("held"))
    place = F.row_number().over(W.partitionBy("meter_id", "part").orderBy("w"))
    return own.join(held, ["meter_id", "part"]).withColumn("o", (F.col("earlier") + place - 1).cast("long")).drop("part", "held", "earlier")


def _let(value: Column, then) -> Column:
    """``then`` of a value that is worked out once."""
    return F.transform(F.array(value), then)[0]


def _worked_out(df: DataFrame, *keep: str, **value: Column) -> DataFrame:
    """``keep`` and a column of a value that later filters and columns take as it is: they are not moved below a generator, which would repeat its work for each use."""
    (name, one), = value.items()
    return df.select(*keep, F.explode(F.array(one)).alias(name))


def segment_events(points: DataFrame, cfg: DetectorConfig) -> DataFrame:
    """(meter_id, a, b, last1, first2) of the segments of ``numbered`` windows that show an event."""
    cap = cfg.max_w2
    size = max(BLOCK, cap + 1)
    dims = range(len(cfg.features))
    x = [(F.col(c) / cfg.scale).alias(f"x{d}") for d, c in enumerate(cfg.features)]
    home = F.expr(f"o div {size}")
    blocks = F.when(F.col("o") % size >= size - cap, F.array(home, home + 1)).otherwise(F.array(home))
    row = points.select("meter_id", "o", *x, F.explode(blocks).alias("k"))

    def near(n: Column) -> Column:
        gap = [F.col(f"x{d}") - n[f"x{d}"] for d in dims]
        return sum((F.abs(g) for g in gap), F.lit(0.0)) <= cfg.eps if cfg.metric == "cityblock" else sum((g * g for g in gap), F.lit(0.0)) <= cfg.eps**2

    order = W.partitionBy("meter_id", "k").orderBy("o")
    row = row.withColumn("others", F.collect_list(F.struct("o", *[f"x{d}" for d in dims])).over(order.rowsBetween(-cap, cap)))
    far = F.array_max(F.transform(F.filter("others", lambda n: (n["o"] < F.col("o")) & ~F.coalesce(near(n), F.lit(False))), lambda n: n["o"]))
    row = row.select("meter_id", "k", "o", F.transform(F.filter("others", near), lambda n: n["o"]).alias("near"), far.alias("far"))
    back = order.rowsBetween(-cap, 0)
    row = row.withColumn("lists", F.collect_list("near").over(back)).withColumn("far", F.max("far").over(back)).where(home == F.col("k"))
    # segments that begin after the last window that is far from a later one are quiet
    row = row.withColumn("least", F.col("o") + 1 - F.size("lists")).where("far >= least")
    seg = row.select("meter_id", F.col("o").alias("b"), "least", "lists", F.explode(F.sequence("least", "far")).alias("a"))
    inside = lambda j: (j >= F.col("a")) & (j <= F.col("b"))
    rest = F.slice("lists", (F.col("a") - F.col("least") + 1).cast("int"), (F.col("b") - F.col("a") + 1).cast("int"))
    # from here on, places count from the beginning of the segment
    key = ["meter_id", "a", "b"]
    seg = _worked_out(seg, *key, near=F.transform(rest, lambda n: F.transform(F.filter(n, inside), lambda j: (j - F.col("a")).cast("int"))))
    seg = _worked_out(seg, *key, "near", core=F.transform("near", lambda n: F.size(n) >= cfg.min_pts))
    core_names = lambda n, names: F.transform(F.filter(n, lambda j: F.col("core")[j]), lambda j: names[j])

    def join(names: Column, i: Column) -> Column:
        """The clusters that core ``i`` is near to become the least-named of them."""
        renamed = lambda t: F.when(F.array_min(t) == F.array_max(t), names).otherwise(F.transform(names, lambda k: F.when(F.array_contains(t, k), F.array_min(t)).otherwise(k)))
        return _let(core_names(F.col("near")[i], names), renamed)

    alone = F.transform("core", lambda c, i: F.when(c, i))
    seg = _worked_out(seg, *key, "near", "core", names=F.aggregate(F.filter(alone, lambda i: i.isNotNull()), alone, join))
    # a border point joins the least-named cluster in reach
    seg = _worked_out(seg, *key, names=F.transform("near", lambda n: F.array_min(core_names(n, F.col("names")))))
    length = F.size("names")

    def cluster(k: Column) -> Column:
        last = length - F.array_position(F.reverse("names"), k)
        return F.struct(k.alias("k"), (F.array_position("names", k) - 1).alias("f"), last.alias("l"), F.size(F.filter("names", lambda o: o == k)).alias("n"))

    filled = lambda c: c["n"] >= (1 - cfg.temp_eps) * (c["l"] - c["f"] + 1)
    seg = _worked_out(seg, *key, "names", kinds=F.filter(F.array_distinct("names"), lambda k: k.isNotNull())).where(F.size("kinds") > 1)
    seg = _worked_out(seg.withColumn("length", length), *key, "length", cl=F.filter(F.transform("kinds", cluster), filled))

    def pair(u: Column, v: Column) -> Column:
        loss = u["l"] + 1 - u["n"] + F.col("length") - v["f"] - v["n"]
        return F.struct(loss.alias("loss"), u["k"].alias("k1"), v["k"].alias("k2"), u["l"].alias("last1"), v["f"].alias("first2"))

    pairs = F.flatten(F.transform("cl", lambda u: F.transform(F.filter("cl", lambda v: u["l"] < v["f"]), lambda v: pair(u, v))))
    seg = _worked_out(seg, *key, e=F.array_min(F.filter(pairs, lambda e: e["loss"] < cfg.loss_threshold))).where("e is not null")
    return seg.select(*key, (F.col("a") + F.col("e.last1")).alias("last1"), (F.col("a") + F.col("e.first2")).alias("first2"))


def detect_relational(features: DataFrame, cfg: DetectorConfig = DetectorConfig(), chunk_windows: int | None = None) -> DataFrame:
    """The outputs of ``detect``: runs of beginnings that keep the event give the backward pass, a short walk follows W2.

    The walk goes through chunks of a meter as in ``detect_chunked``: first from
    each place at which W2 can begin, then once from the true one.
    """
    pt = materialize(numbered(features.select("meter_id", "w", *dict.fromkeys(["p", *cfg.features]))), "points")
    det = materialize(segment_events(pt, cfg), "segments")
    o = W.partitionBy("meter_id", "b").orderBy("a")
    joined = F.col("a") == F.lag("a").over(o) + 1
    if cfg.same_event == "overlap":
        joined = joined & (F.col("last1") + 1 <= F.lag("first2").over(o)) & (F.lag("last1").over(o) + 1 <= F.col("first2"))
    fresh = F.when(joined, 0).otherwise(1)
    whole = W.partitionBy("meter_id", "b", "isle").orderBy("a").rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    runs = det.withColumn("fresh", fresh).withColumn("isle", F.sum("fresh").over(o))
    last = (lambda c: F.last(c).over(whole)) if cfg.backward else F.col
    rep = runs.select("meter_id", "a", "b", last("last1").alias("last1"), last("first2").alias("first2"))
    where = {"transition_start": "last1 + 1", "midpoint": "(last1 + 1 + first2) div 2", "post_start": "first2"}[cfg.event_pos]
    place = pt.select("meter_id", F.col("o").alias("at"), F.col("w").alias("event_w"))
    rep = rep.withColumn("at", F.expr(where)).join(place, ["meter_id", "at"])
    rep = rep.groupBy("meter_id", "b").agg(F.collect_list(F.struct("a", "first2", "event_w")).alias("found"))
    pt = pt.select("meter_id", "w", F.col("o").alias("b"), F.expr(f"o div {chunk_windows or BLOCK}").alias("chunk"))
    found = materialize(pt.join(rep, ["meter_id", "b"], "left"), "found")

    def step(start: int, b: int, options) -> tuple[int, dict | None]:
        """Where W2 begins after ``b``, and the event found there."""
        event = None if options is None else next((e for e in options if e["a"] == start), None)
        if event is not None:
            return int(event["first2"]) if cfg.after_event == "keep_post" else b + 1, event
        return b + 1 if b - start + 1 > cfg.max_w2 else start, None

    def ends(pdf: pd.DataFrame) -> pd.DataFrame:
        """How far before the next chunk W2 begins, by how far before this one it does."""
        pdf = pdf.sort_values("b")
        first = int(pdf.b.iloc[0])
        groups = {first - e: [e] for e in range(cfg.max_w2 + 1)}
        for b, options in zip(pdf.b.tolist(), pdf.found):
            merged: dict[int, list[int]] = {}
            for start, entries in groups.items():
                merged.setdefault(step(start, b, options)[0], []).extend(entries)
            groups = merged
        exits = [0] * (cfg.max_w2 + 1)
        for start, entries in groups.items():
            for e in entries:
                exits[e] = first + len(pdf) - start
        return pd.DataFrame({"meter_id": [pdf.meter_id.iloc[0]], "chunk": [pdf.chunk.iloc[0]], "exits": [exits]})

    def fold(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("chunk")
        entry, entries = 0, []
        for exits in pdf.exits:
            entries.append(entry)
            entry = int(exits[entry])
        return pd.DataFrame({"meter_id": pdf.meter_id, "chunk": pdf.chunk, "entry": entries})

    def walk(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("b")
        start, events = int(pdf.b.iloc[0]) - int(pdf.entry.iloc[0]), []
        for b, options in zip(pdf.b.tolist(), pdf.found):
            start, event = step(start, b, options)
            events.append(event)
        frame = pd.DataFrame({"meter_id": pdf.meter_id.to_numpy(), "s": pdf.w.to_numpy(), "d": [e is not None for e in events]})
        frame["event_s"] = pd.array([None if e is None else int(e["event_w"]) for e in events], dtype="Int64")
        return frame

    exits = found.groupBy("meter_id", "chunk").applyInPandas(ends, "meter_id int, chunk long, exits array<long>")
    entries = exits.groupBy("meter_id").applyInPandas(fold, "meter_id int, chunk long, entry long")
    return found.join(entries, ["meter_id", "chunk"]).groupBy("meter_id", "chunk").applyInPandas(walk, "meter_id int, s long, d boolean, event_s long")

"""Near-duplicate vectors by Euclidean p-stable hashing.

Vectors are brought to unit length. One hash value is ``floor((a . x + b) / W)``
with Gaussian a and uniform b; a table joins ``K`` of them, and two vectors that
agree in one of ``T`` tables are candidates. K follows from the largest label's
rows (so that chance candidates stay below one a vector), T from the wanted
recall at the threshold itself. Candidates meet in bounded blocks (see
``blocks``), where all cosines are computed in double precision and each pair is
counted once; equal vectors are one class with a count.

Defined results: a vector that is null, empty, zero or has a null or non-finite
component, or whose label is null, links with nothing (0 links, its own
component, kept); vectors of different length never link; rows that repeat an
id count as vectors of their own but share that id's component; a null id has
the component of its class; an empty table gives no rows.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from switchscan.llm.blocks import meetings, shared_keys, streamed_groups
from switchscan.llm.components import components
from switchscan.llm.jaccard import _mix
from switchscan.llm.storage import materialize

THRESHOLD = 0.93
WIDTH = 2.5
#: Unit vectors at this distance count as chance neighbours, cosine about 0.2.
FAR = 1.25
RECALL = 0.99
CHANCE = 0.5
BLOCK = 1024


def collision(distance: float, width: float = WIDTH) -> float:
    """Probability that two vectors so far apart share one hash value."""
    r = width / distance
    return math.erf(r / math.sqrt(2)) - math.sqrt(2 / math.pi) / r * (1 - math.exp(-r * r / 2))


def parameters(rows: int, threshold: float, recall: float = RECALL) -> tuple[int, int]:
    """(K, T) for so many rows with one label."""
    near, far = collision(math.sqrt(2 * (1 - threshold))), collision(FAR)
    k = 4
    while True:
        t = math.ceil(math.log(1 - recall) / math.log(1 - near**k))
        if t * rows * far**k <= CHANCE or k >= 64:
            return k, t
        k += 1


def _signed(x: np.ndarray) -> np.ndarray:
    return x.view(np.int64)


def near_duplicates(vectors: DataFrame, *, id_col: str = "vec_id", vector_col: str = "embedding", label_col: str = "label", threshold: float = THRESHOLD, recall: float = RECALL, seed: int = 17) -> DataFrame:
    """(vec_id, n_links, component_id, kept) of every row."""
    spark = vectors.sparkSession
    read = vectors.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vector_col).cast("array<double>").alias("x"), F.col(label_col).cast("string").alias("label"))

    def sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Class of each row (0 for one that links with nothing); its vector the first time in a task."""
        told: set[int] = set()
        for batch in batches:
            cls, cls2, raw = [], [], []
            for x, label in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist()):
                v = np.array([np.nan if e is None else e for e in x or ()], np.float64)
                length = float(np.sqrt(v @ v)) if len(v) and np.isfinite(v).all() else 0.0
                if label is None or not (length > 0 and math.isfinite(length)):
                    cls.append(0)
                    cls2.append(0)
                    raw.append(None)
                    continue
                v = v + 0.0  # one zero
                words = np.concatenate((v.view(np.uint64), np.frombuffer(label.encode().ljust(-(-max(len(label.encode()), 1) // 8) * 8, b"\0"), np.uint64), [np.uint64(len(v))]))
                places = _mix(np.arange(1, len(words) + 1, dtype=np.uint64))
                a = int(_signed(_mix(words * (places | np.uint64(1)) + places).sum(dtype=np.uint64).reshape(1))[0]) or 1
                b = int(_signed(np.bitwise_xor.reduce(_mix(words ^ _mix(places))).reshape(1))[0])
                cls.append(a)
                cls2.append(b)
                raw.append((v / length).tobytes() if a not in told else None)
                if len(told) < 500_000:
                    told.add(a)
            yield pa.RecordBatch.from_pydict({"vec_id": batch.column(0), "label": batch.column(2), "cls": pa.array(cls, pa.int64()), "cls2": pa.array(cls2, pa.int64()), "unit_vector": pa.array(raw, pa.binary())})

    signed = materialize(read.mapInArrow(sign, "vec_id long, label string, cls long, cls2 long, unit_vector binary"), "vectors")
    # a task that has told a class leaves the vector out; some row of the class has it
    classes = signed.where("cls <> 0").groupBy("label", "cls", "cls2").agg(F.min("vec_id").alias("rep"), F.count("*").alias("copies"))
    classes = materialize(classes, "vector-classes")
    most = classes.groupBy("label").agg(F.count("*").alias("c")).agg(F.max("c")).first()[0] or 0
    k, t = parameters(max(most, 2), threshold, recall)

    def hashes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lines: dict[int, tuple[np.ndarray, np.ndarray]] = {}
        weights = np.random.default_rng(seed).integers(1, 1 << 63, (t, k), dtype=np.uint64) | np.uint64(1)
        for batch in batches:
            ids, labels, raw = np.asarray(batch.column(0)), batch.column(1).to_pylist(), batch.column(2).to_pylist()
            sizes = np.array([len(r) // 8 for r in raw])
            for d in np.unique(sizes):
                if d not in lines:
                    rng = np.random.default_rng([seed, int(d)])
                    lines[d] = rng.standard_normal((d, t * k)), rng.uniform(0, WIDTH, t * k)
                a, b = lines[d]
                rows = np.flatnonzero(sizes == d)
                for i in range(0, len(rows), 1000):
                    part = rows[i : i + 1000]
                    x = np.frombuffer(b"".join(raw[j] for j in part), np.float64).reshape(len(part), d)
                    cell = np.floor((x @ a + b) / WIDTH).astype(np.int64).view(np.uint64).reshape(len(part), t, k)
                    own = np.array([hash_text(labels[j]) for j in part], np.uint64)[:, None] + np.arange(t, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(d)
                    token = _mix((_mix(cell * weights + weights).sum(axis=2, dtype=np.uint64)) ^ _mix(own))
                    yield pa.RecordBatch.from_pydict({"token": _signed(token.ravel()), "cls": np.repeat(ids[part], t), "n": np.ones(len(part) * t, np.int32)})

    def hash_text(label: str) -> int:
        h = 1469598103934665603
        for c in label.encode():
            h = (h ^ c) * 1099511628211 % (1 << 64)
        return h

    keys = signed.where("unit_vector is not null").select("cls", "label", "unit_vector").mapInArrow(hashes, "token long, cls long, n int")
    shared = shared_keys(keys, "vectors")
    rows, placed = meetings(shared, classes.select("cls", F.lit(1).alias("n"), "rep", "copies"), "vectors", most_docs=BLOCK, most_weight=1 << 40)

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for group in streamed_groups(batches, "unit"):
            seen, pick = set(), []
            for i, key in enumerate(zip(group["side"], group["cls"])):
                if key not in seen:
                    seen.add(key)
                    pick.append(i)
            x = np.stack([np.frombuffer(group["unit_vector"][i], np.float64) for i in pick])
            side, cls, rep, copies = (np.array([group[name][i] for i in pick]) for name in ("side", "cls", "rep", "copies"))
            first = np.flatnonzero(side == 0)
            second = np.flatnonzero(side == 1) if (side == 1).any() else first
            root = np.arange(len(pick))
            count, edges = np.zeros(len(pick), np.int64), []

            def find(i: int) -> int:
                while root[i] != i:
                    root[i] = root[root[i]]
                    i = root[i]
                return i

            close = x[first] @ x[second].T >= threshold
            if second is first:
                np.fill_diagonal(close, False)
                count[first] += close @ copies[second]
            else:
                count[first] += close @ copies[second]
                count[second] += close.T @ copies[first]
            for i, j in zip(*np.nonzero(close)):
                a, b = find(first[i]), find(second[j])
                if a != b:
                    root[a] = b
                    edges.append((int(rep[first[i]]), int(rep[second[j]])))
            have = np.flatnonzero(count)
            u, v = [e[0] for e in edges], [e[1] for e in edges]
            yield pa.RecordBatch.from_pydict({
                "cls": pa.array([*cls[have].tolist(), *[None] * len(edges)], pa.int64()), "links": pa.array([*count[have].tolist(), *[None] * len(edges)], pa.int64()),
                "u": pa.array([*[None] * len(have), *u], pa.int64()), "v": pa.array([*[None] * len(have), *v], pa.int64()),
            })

    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    with_vector = signed.where("unit_vector is not null").select("cls", "unit_vector").join(placed.select("cls").distinct(), "cls", "left_semi")
    gathered = rows.join(with_vector, "cls").select("unit", "side", "cls", "rep", "copies", "unit_vector").repartition(parts, "unit").sortWithinPartitions("unit")
    found = materialize(gathered.mapInArrow(meet, "cls long, links long, u long, v long"), "vector-links")
    links = found.where("cls is not null").groupBy("cls").agg(F.sum("links").alias("links"))
    groups = components(found.where("u is not null and v is not null").select("u", "v")).withColumnRenamed("node", "rep")
    labelled = classes.join(links, "cls", "left").join(groups, "rep", "left").select("label", "cls", "cls2", "copies", "links", F.coalesce("component", "rep").alias("component_id"))
    out = signed.select("vec_id", "label", "cls", "cls2").join(labelled, ["label", "cls", "cls2"], "left")
    n_links = F.coalesce(F.col("copies") - 1, F.lit(0)) + F.coalesce("links", F.lit(0))
    component = F.coalesce("component_id", "vec_id")
    return out.select("vec_id", n_links.cast("long").alias("n_links"), component.alias("component_id"), F.col("vec_id").eqNullSafe(component).alias("kept"))


#: All pairs of a label, and the closure of their links.
ORACLE = f"""WITH RECURSIVE x AS (SELECT vec_id, label, CAST(embedding AS DOUBLE[]) AS e FROM embeddings),
v AS MATERIALIZED (SELECT vec_id, label, e, sqrt(list_dot_product(e, e)) AS n FROM x
 WHERE label IS NOT NULL AND e IS NOT NULL AND len(e) > 0 AND len(list_filter(e, lambda q: q IS NULL OR NOT isfinite(q))) = 0 AND len(list_filter(e, lambda q: q <> 0)) > 0),
l AS MATERIALIZED (SELECT a.vec_id AS u, b.vec_id AS v FROM v a JOIN v b ON a.label = b.label AND a.vec_id <> b.vec_id AND len(a.e) = len(b.e) WHERE list_dot_product(a.e, b.e) / (a.n * b.n) >= {THRESHOLD}),
r(d, c) AS (SELECT vec_id, vec_id FROM x UNION SELECT l.v, r.c FROM r JOIN l ON l.u = r.d WHERE r.c < l.v),
m AS (SELECT d, min(c) AS c FROM r GROUP BY d)
SELECT x.vec_id, CAST(coalesce(k.n, 0) AS BIGINT) AS n_links, m.c AS component_id, x.vec_id = m.c AS kept
FROM x JOIN m ON m.d = x.vec_id LEFT JOIN (SELECT u, count(*) AS n FROM l GROUP BY u) k ON k.u = x.vec_id"""

"""N-gram Jaccard join: groups of documents whose word-shingle sets overlap.

A document is the set of its 5-word shingles (all its words as one if it has
fewer). Sets are in one global order, shingles with the rarest words first, so
two sets that overlap enough share one of their first tokens (the prefix).

1. A sketch of word frequencies over all texts fixes the order. It has a fixed
   number of slots; collisions change the order, never the result.
2. Each text becomes its token set. Equal sets are one class. A class gives its
   prefix tokens; a stream of equal tokens in order of size connects its classes
   to the first one, and breaks where sizes are too far apart for a link.
   Tokens of few classes give only the pairs that share as many of them and that
   a sketch of counts cannot rule out (a pair that shares a token of many is
   connected by it). Components of this candidate graph hold every possible link.
3. Components are cut into blocks of bounded size; two blocks meet only if a
   token of both prefixes is shared and their sizes allow a link. In a meeting,
   sets are stored in a trie; each probing set walks it, nodes share the overlap
   of their common tokens, and subtrees that can no longer reach the required
   overlap are left out. The check is exact on whole sets.
4. A meeting returns a spanning forest of its links, whose components over the
   corpus are the groups. No list of all pairs exists at any point.

Defined results: null and wordless texts have an empty set and are linked with
nothing (component = own id); a null id gets the group of its set, or null if
none; rows that repeat an id count as one document; empty tables give no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from switchscan.llm.blocks import meetings, shared_keys, streamed_groups, tested_edges
from switchscan.llm.components import components
from switchscan.llm.storage import materialize, release, settle

SHINGLE = 5
#: Tokens that the prefixes of a linked pair share.
SHARED = 4
SLOTS = 1 << 18
BLOCK_DOCS = 512
BLOCK_TOKENS = 1_000_000
#: Candidate lists of at most so many ids are broadcast.
BROADCAST_ROWS = 1_000_000
_CHUNKS = 64

_rng = np.random.default_rng(20240229)
_BYTE = _rng.integers(1, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_PLACE = _rng.integers(1, 1 << 63, SHINGLE + 1, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_BASE = 0x9E3779B97F4A7C15
_BACK = pow(_BASE, -1, 1 << 64)
_POWERS: dict[str, np.ndarray] = {}


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the base and of its inverse modulo 2**64, at least n of each."""
    if len(_POWERS.get("up", ())) < n:
        size = max(n, 1 << 16)
        for name, base in (("up", _BASE), ("down", _BACK)):
            steps = np.full(size, base, np.uint64)
            steps[0] = 1
            _POWERS[name] = np.multiply.accumulate(steps)
    return _POWERS["up"], _POWERS["down"]


def _mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(31))) * np.uint64(0xD6E8FEB86659FD93)
    h = (h ^ (h >> np.uint64(29))) * np.uint64(0xCA5A826395121157)
    return h ^ (h >> np.uint64(32))


def word_hashes(text: str | None) -> np.ndarray:
    """64-bit hash of each word, A to Z lower-cased."""
    if not text:
        return np.zeros(0, np.uint64)
    raw = np.frombuffer(text.encode(errors="surrogatepass"), np.uint8)
    solid = np.zeros(len(raw) + 2, bool)
    np.logical_not(_SPACE[raw], out=solid[1:-1])
    edges = np.flatnonzero(solid[1:] != solid[:-1])
    start, end = edges[::2], edges[1::2]
    up, down = _powers(len(raw) + 1)
    run = np.zeros(len(raw) + 1, np.uint64)
    np.cumsum(_BYTE[_LOWER[raw]] * up[: len(raw)], out=run[1:])
    return _mix((run[end] - run[start]) * down[start] + (end - start).astype(np.uint64))


def token_set(words: np.ndarray, rarity: np.ndarray) -> np.ndarray:
    """Ascending tokens of the set: 5 bits of frequency class, then 59 of the shingle's hash."""
    if len(words) == 0:
        return words
    n = min(SHINGLE, len(words))
    count = len(words) - n + 1
    cls = rarity[words >> np.uint64(46)]
    h, rare = np.full(count, int(_PLACE[SHINGLE]) * n % (1 << 64), np.uint64), cls[:count].copy()
    for k in range(n):
        h += words[k : k + count] * _PLACE[k]
        np.minimum(rare, cls[k : k + count], out=rare)
    return np.unique((rare.astype(np.uint64) << np.uint64(59)) | (_mix(h) >> np.uint64(5)))


def class_of(tokens: np.ndarray) -> tuple[int, int]:
    """128 bits of the set, as two signed 64-bit numbers."""
    a = _mix(tokens + np.uint64(len(tokens))).sum(dtype=np.uint64)
    b = np.bitwise_xor.reduce(_mix(tokens * np.uint64(0xA24BAED4963EE407)))
    return int(a.astype(np.int64)), int(b.astype(np.int64))


def prefix_length(n: int) -> int:
    """Tokens of which linked sets that are not equal share ``SHARED``: sets of fewer than 4 link with equal ones alone, all others share 4 at least."""
    return min(n - (4 * n + 4) // 5 + SHARED, n)


def required(a: int, b: int) -> int:
    """Least intersection with 100 * intersection >= 80 * union."""
    return -(-4 * (a + b) // 9)


def sketch_of(tokens: np.ndarray) -> bytes:
    """Counts of the tokens by their low bits, 8 to 16 a count for all but small sets; None if one does not fit a byte."""
    size = max(32, 1 << (len(tokens) // 8 | 1).bit_length() - 1)
    counts = np.bincount((tokens & np.uint64(size - 1)).astype(np.int64), minlength=size)
    return counts.astype(np.uint8).tobytes() if counts.max(initial=0) < 256 else None


def may_link(a: bytes | None, b: bytes | None) -> bool:
    """False only if the sketches leave too small an intersection: it is at most the sum of the lesser counts."""
    if a is None or b is None:
        return True
    x, y = np.frombuffer(a, np.uint8).astype(np.int64), np.frombuffer(b, np.uint8).astype(np.int64)
    if len(x) > len(y):
        x, y = y, x
    y = y.reshape(-1, len(x)).sum(axis=0)
    return 9 * int(np.minimum(x, y).sum()) >= 4 * int(x.sum() + y.sum())


class Trie:
    """Ordered sets as a path-compressed trie: arrays of nodes, parents before children."""

    def __init__(self, sets: list[np.ndarray]):
        big = [s.astype(">u8").tobytes() for s in sets]
        order = sorted(range(len(sets)), key=big.__getitem__)
        parts: list[np.ndarray] = []
        parent, begin, end, member = [-1], [0], [0], [-1]  # the root
        at = 0
        path = [(0, 0)]  # (node, depth at its end) from the root down
        for k, i in enumerate(order):
            s = sets[i]
            lcp = 0
            if k:
                before = sets[order[k - 1]]
                m = min(len(s), len(before))
                differ = np.flatnonzero(s[:m] != before[:m])
                lcp = int(differ[0]) if len(differ) else m
            last = None
            while path[-1][1] > lcp:
                last = path.pop()
            if path[-1][1] < lcp:  # cut the edge of ``last``: its upper part becomes a node of its own
                node, depth = last
                top = len(parent)
                cut = end[node] - (depth - lcp)
                parent.append(parent[node])
                begin.append(begin[node])
                end.append(cut)
                member.append(-1)
                parent[node], begin[node] = top, cut
                path.append((top, lcp))
            leaf = len(parent)
            parent.append(path[-1][0])
            begin.append(at)
            end.append(at + len(s) - lcp)
            member.append(i)
            parts.append(s[lcp:])
            at += len(s) - lcp
            path.append((leaf, len(s)))
        self.tokens = np.concatenate(parts) if parts else np.zeros(0, np.uint64)
        self.parent, self.begin, self.end, self.member = map(np.asarray, (parent, begin, end, member))
        n = len(parent)
        children: list[list[int]] = [[] for _ in range(n)]
        for v in range(1, n):
            children[parent[v]].append(v)
        self.depth = np.zeros(n, np.int64)
        self.least, self.most = np.full(n, 1 << 60), np.zeros(n, np.int64)  # sizes of the sets below
        walk = [0]
        self.levels: list[np.ndarray] = []
        while walk:
            here = [c for v in walk for c in children[v]]
            if here:
                h = np.asarray(here)
                self.depth[h] = self.depth[self.parent[h]] + self.end[h] - self.begin[h]
                self.levels.append(h)
            walk = here
        size = np.array([len(s) for s in sets], np.int64)
        leaves = self.member >= 0
        self.least[leaves] = self.most[leaves] = size[self.member[leaves]]
        for h in reversed(self.levels):
            np.minimum.at(self.least, self.parent[h], self.least[h])
            np.maximum.at(self.most, self.parent[h], self.most[h])
        self.vocabulary, self.local = np.unique(self.tokens, return_inverse=True)

    def probe(self, s: np.ndarray) -> np.ndarray:
        """Members whose set is linked with ``s``."""
        have = np.zeros(len(self.vocabulary) + 1, bool)
        at = np.searchsorted(self.vocabulary, s)
        at[at == len(self.vocabulary)] = 0
        have[at[self.vocabulary[at] == s]] = True
        n = len(s)
        overlap = np.zeros(len(self.parent), np.int64)
        alive = np.zeros(len(self.parent), bool)
        alive[0] = True
        found = []
        for h in self.levels:
            h = h[alive[self.parent[h]]]
            if len(h) == 0:
                break
            size = self.end[h] - self.begin[h]
            stop = np.cumsum(size)
            flat = np.repeat(self.begin[h] - (stop - size), size) + np.arange(stop[-1])
            hits = np.concatenate(([0], np.cumsum(have[self.local[flat]])))
            overlap[h] = overlap[self.parent[h]] + hits[stop] - hits[stop - size]
            # what is left: of the probe at most all not yet matched, of the subtree its longest rest
            reach = overlap[h] + np.minimum(n - overlap[h], self.most[h] - self.depth[h])
            lower = np.maximum(self.least[h], -(-4 * n // 5))
            alive[h] = (9 * reach >= 4 * (n + lower)) & (5 * self.most[h] >= 4 * n) & (4 * self.least[h] <= 5 * n)
            done = h[alive[h] & (self.member[h] >= 0)]
            if len(done):
                found.append(self.member[done[9 * overlap[done] >= 4 * (n + self.depth[done])]])
        return np.concatenate(found) if found else np.zeros(0, np.int64)


def meeting_links(sides: list[int], sets: list[np.ndarray]) -> list[tuple[int, int]]:
    """A spanning forest of the links of a meeting: within side 0 if it is alone, else between sides 0 and 1."""
    root = list(range(len(sets)))

    def find(i: int) -> int:
        while root[i] != i:
            root[i] = root[root[i]]
            i = root[i]
        return i

    stored = [i for i, side in enumerate(sides) if side == 0]
    probing = [i for i, side in enumerate(sides) if side == 1] or stored
    out = []
    if not stored or len(sets) < 2:
        return out
    trie = Trie([sets[i] for i in stored])
    for i in probing:
        for k in trie.probe(sets[i]):
            j = stored[int(k)]
            a, b = find(i), find(j)
            if a != b:
                root[a] = b
                out.append((i, j))
    return out


def _texts(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))


def _few_at_a_time(column: pa.Array, step: int = 256) -> Iterator[str | None]:
    """The texts of a batch, of which few are held as Python strings at once."""
    for i in range(0, len(column), step):
        yield from column.slice(i, step).to_pylist()


def word_classes(texts: DataFrame) -> np.ndarray:
    """Frequency class (0 to 31, rare first) of each sketch slot, from all texts."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(SLOTS, np.int64)
        for batch in batches:
            for text in _few_at_a_time(batch.column(0)):
                words = word_hashes(text)
                if len(words):
                    np.add.at(total, (words >> np.uint64(46)).astype(np.int64), 1)
        width = SLOTS // _CHUNKS
        parts = total.reshape(_CHUNKS, width)
        some = [k for k in range(_CHUNKS) if parts[k].any()]
        yield pa.RecordBatch.from_pydict({"chunk": pa.array(some, pa.int32()), "counts": pa.array([parts[k].tobytes() for k in some], pa.binary())})

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        for batch in batches:
            for k, raw in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                x = np.frombuffer(raw, np.int64)
                sums[k] = sums[k] + x if k in sums else x
        yield pa.RecordBatch.from_pydict({"chunk": pa.array(list(sums), pa.int32()), "counts": pa.array([x.tobytes() for x in sums.values()], pa.binary())})

    schema = "chunk int, counts binary"
    rows = texts.select("text").mapInArrow(count, schema).repartition(_CHUNKS, "chunk").mapInArrow(add, schema).collect()  # SLOTS counts in all
    total = np.zeros((_CHUNKS, SLOTS // _CHUNKS), np.int64)
    for r in rows:
        total[r.chunk] += np.frombuffer(bytes(r.counts), np.int64)
    mean = max(total.sum() / SLOTS, 1.0)
    return np.clip(np.round(2 * np.log2((total.ravel() + 1) / mean)) + 8, 0, 31).astype(np.uint8)


def jaccard_groups(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_shingles, component_id) of every row."""
    spark = docs.sparkSession
    texts = _texts(docs, id_col, text_col)
    rarity = spark.sparkContext.broadcast(word_classes(texts))

    def signatures(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        told: set[int] = set()
        for batch in batches:
            n, c1, c2, sketch = [], [], [], []
            for text in _few_at_a_time(batch.column(1)):
                tokens = token_set(word_hashes(text), rarity.value)
                a, b = class_of(tokens) if len(tokens) else (0, 0)
                n.append(len(tokens))
                c1.append(a)
                c2.append(b)
                # a task gives the sketch of a class once
                new = len(tokens) and a not in told
                sketch.append(sketch_of(tokens) if new else None)
                if new and len(told) < 1_000_000:
                    told.add(a)
            yield pa.RecordBatch.from_pydict({"doc_id": batch.column(0), "n": pa.array(n, pa.int64()), "cls": pa.array(c1, pa.int64()), "cls2": pa.array(c2, pa.int64()), "sketch": pa.array(sketch, pa.binary())})

    signed = materialize(texts.mapInArrow(signatures, "doc_id long, n long, cls long, cls2 long, sketch binary"), "jaccard-sets")

    def spread(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """The prefix tokens of each class, once a task; made from the texts again, which costs less than keeping them."""
        told: set[int] = set()
        for batch in batches:
            for i in range(0, batch.num_rows, 512):
                part, cls, n = [], [], []
                for text in batch.column(0).slice(i, 512).to_pylist():
                    tokens = token_set(word_hashes(text), rarity.value)
                    a = class_of(tokens)[0] if len(tokens) else 0
                    if len(tokens) < SHARED or a in told:
                        continue
                    if len(told) < 1_000_000:
                        told.add(a)
                    part.append(tokens[: prefix_length(len(tokens))])
                    cls.append(a)
                    n.append(len(tokens))
                if part:
                    sizes = [len(p) for p in part]
                    yield pa.RecordBatch.from_pydict({"token": np.concatenate(part).view(np.int64), "cls": np.repeat(np.array(cls, np.int64), sizes), "n": np.repeat(np.array(n, np.int32), sizes)})

    tokens = texts.select("text").mapInArrow(spread, "token long, cls long, n int")
    shared = shared_keys(tokens, "jaccard", widest=1.25)
    settle(spark)
    classes = materialize(signed.where("n > 0").groupBy("cls", "cls2", "n").agg(F.min("doc_id").alias("rep")), "jaccard-classes")
    step = F.floor(F.log(F.col("n").cast("double")) / F.log(F.lit(1.25))).cast("int")
    sketches = signed.where("sketch is not null").select("cls", "sketch").dropDuplicates(["cls"])
    edges = tested_edges(shared, sketches, may_link, "jaccard", common=SHARED)
    settle(spark)
    rows, placed = meetings(shared, classes.select("cls", "n", "rep"), "jaccard", most_docs=BLOCK_DOCS, most_weight=BLOCK_TOKENS, step=step, edges=edges)
    release(shared)
    release(edges)
    settle(spark)
    needed = placed.select(F.col("rep").alias("doc_id")).distinct()
    needed = F.broadcast(needed) if placed.count() <= BROADCAST_ROWS else needed
    wanted = texts.where("text is not null").join(needed, "doc_id", "left_semi").withColumnRenamed("doc_id", "rep")

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for group in streamed_groups(batches, "unit"):
            sides, sets, reps, seen = [], [], [], set()
            for side, cls, rep, text in zip(group["side"], group["cls"], group["rep"], group["text"]):
                if (side, cls) in seen:
                    continue
                tokens = token_set(word_hashes(text), rarity.value)
                if len(tokens) and class_of(tokens)[0] == cls:  # an id may stand for other texts too
                    seen.add((side, cls))
                    sides.append(side)
                    sets.append(tokens)
                    reps.append(rep)
            links = meeting_links(sides, sets)
            if links:
                yield pa.RecordBatch.from_pydict({"u": pa.array([reps[i] for i, _ in links], pa.int64()), "v": pa.array([reps[j] for _, j in links], pa.int64())})

    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    gathered = rows.join(wanted, "rep").select("unit", "side", "cls", "rep", "text").repartition(parts, "unit").sortWithinPartitions("unit")
    links = materialize(gathered.mapInArrow(meet, "u long, v long"), "jaccard-links")
    release(placed)
    settle(spark)
    groups = components(links)
    labelled = classes.join(groups.withColumnRenamed("node", "rep"), "rep", "left").select("cls", "cls2", "n", F.coalesce("component", "rep").alias("component_id"))
    out = signed.select("doc_id", "n", "cls", "cls2").join(labelled, ["cls", "cls2", "n"], "left")
    return out.select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("component_id", "doc_id").alias("component_id"))


_LOWER_SQL = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
#: All pairs that share a shingle, and the closure of their links.
ORACLE = f"""WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all({_LOWER_SQL}, '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
s AS MATERIALIZED (SELECT DISTINCT doc_id, g FROM (SELECT doc_id, array_to_string(w[k:k + {SHINGLE - 1}], ' ') AS g FROM (SELECT doc_id, w, unnest(generate_series(1, greatest(len(w) - {SHINGLE - 1}, 1))) AS k FROM w WHERE len(w) > 0))),
n AS MATERIALIZED (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
p AS (SELECT a.doc_id AS u, b.doc_id AS v, count(*) AS c FROM s a JOIN s b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY ALL),
l AS MATERIALIZED (SELECT u, v FROM p JOIN n x ON x.doc_id = u JOIN n y ON y.doc_id = v WHERE 100 * c >= 80 * (x.n + y.n - c)),
e AS MATERIALIZED (SELECT u, v FROM l UNION ALL SELECT v, u FROM l),
r(d, c) AS (SELECT doc_id, doc_id FROM n UNION SELECT e.v, r.c FROM r JOIN e ON e.u = r.d WHERE r.c < e.v)
SELECT w.doc_id, CAST(coalesce(n.n, 0) AS BIGINT) AS n_shingles, coalesce(m.c, w.doc_id) AS component_id
FROM w LEFT JOIN n USING (doc_id) LEFT JOIN (SELECT d, min(c) AS c FROM r GROUP BY d) m ON m.d = w.doc_id"""

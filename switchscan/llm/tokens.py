"""Token ids of a corpus in plane files (see ``planefile``), and reading them back.

Documents are range-partitioned by id and sorted, so files hold the ids in
ascending order. A task encodes and writes file after file, and returns one
manifest row a file; a file counts only if the manifest names it, so tasks that
fail or run twice leave nothing that is read. Offsets over all documents follow
from the manifest's counts.

Defined results: null text is empty and gives the end id alone; rows that
repeat an id are all kept, ordered by their text; a null id comes first and is
given back as null; very long texts are encoded whole, in memory of their size;
other columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from switchscan.llm import planefile
from switchscan.llm.storage import materialize, new_folder

#: White space beyond the plain kinds: texts with it are encoded in one piece.
RARE_SPACE = re.compile("[" + "".join(map(chr, (0x0B, *range(0x1C, 0x20), 0x85, 0xA0, 0x1680, 0x180E, *range(0x2000, 0x200C), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000))) + "]")
#: Full stop or comma beside other punctuation, with which it would be one run.
BESIDE = re.compile(r"[^\w\s][.,]|[.,][^\w\s]|_[.,]|[.,]_")
#: Bytes of letters, digits, white space, stops and commas; of two-byte characters those that begin with C3.
PLAIN_BYTES = b"abcdefghijklmnopqrstuvwxyz0123456789., \n\t\r\xc3" + bytes(range(0x80, 0xC0))
#: Neighbours that might be one run of punctuation; C3 97 and C3 B7 are signs, not letters.
PAIRS = (b"..", b",,", b".,", b",.", b"\xc3\x97", b"\xc3\xb7")
#: Bytes that begin or are white space beyond the plain kinds, or one of the two capitals below.
SUSPECT = bytes((0x0B, *range(0x1C, 0x20), 0xC2, 0xC4, 0xCE, 0xE1, 0xE2, 0xE3))
FILE_IDS = 1 << 22
KEPT = 600_000
#: Masks of the lowest 0 to 8 bytes.
_LOW = np.array([(1 << 8 * n) - 1 for n in range(9)], np.uint64)
#: Kinds of bytes: 0 white space, 1 of a word, 2 a word of its own.
_SPACES = np.ones(256, np.uint8)
_SPACES[[0x09, 0x0A, 0x0C, 0x0D, 0x20]] = 0
_POINTS = _SPACES.copy()
_POINTS[[0x2C, 0x2E]] = 2


class WordEncoder:
    """Encodes texts word by word with a tokenizer that lower-cases and drops white space, remembering words.

    Such a tokenizer never looks across white space, so a text's ids are those
    of its words in turn. Full stops and commas that stand beside no other
    punctuation are words of their own too. Words of at most 15 bytes are packed
    into two whole numbers with their length, and looked up by them many at a
    time. About ``KEPT`` words are remembered, and those of one call beyond
    them. Texts for which this might not hold are encoded whole.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        vocabulary = self.tokenizer.get_vocab()
        self.ends = np.zeros(max(vocabulary.values()) + 1, bool)
        for token, i in vocabulary.items():
            self.ends[i] = token.endswith("</w>")
        self._forget()

    def _forget(self) -> None:
        self.size = 0  # words known
        self.slots = np.full(1 << 16, -1, np.int32)
        self.keys = np.zeros((2, 1 << 15), np.uint64)
        self.begin = np.zeros(1 << 15, np.int64)
        self.count = np.zeros(1 << 15, np.int64)
        self.ids, self.used = np.zeros(1 << 17, "<u4"), 0
        self.long: dict[bytes, int] = {}

    def plain(self, text: str) -> np.ndarray:
        return np.asarray(self.tokenizer.encode(text, add_special_tokens=False).ids, "<u4")

    def _ids_of(self, words: list[str], letters: bool) -> tuple[np.ndarray, np.ndarray]:
        """Ids of the words one after the other, and how many each has; many are encoded at a time.

        A word of letters only is one run of word pieces, the last marked as an
        end. The ids of others are told apart by the place they stand for.
        """
        ids, counts = [], []
        for i in range(0, len(words), 2000):
            part = words[i : i + 2000]
            got = self.tokenizer.encode(" ".join(part), add_special_tokens=False)
            new = np.asarray(got.ids, "<u4")
            if letters:
                upto = np.flatnonzero(self.ends[new]) + 1
                good = len(upto) == len(part)
            else:
                edges = np.cumsum([len(w) + 1 for w in part])
                at = np.asarray(got.offsets, np.int64).reshape(-1, 2)
                upto = np.searchsorted(at[:, 0], edges)
                good = bool((np.diff(at[:, 0]) >= 0).all()) and len(new) == upto[-1]
            if good:
                ids.append(new)
                counts.append(np.diff(upto, prepend=0))
            else:
                each = [self.plain(w) for w in part]
                ids += each
                counts.append(np.array([len(x) for x in each]))
        return np.concatenate(ids), np.concatenate(counts)

    def _add(self, words: list[bytes]) -> np.ndarray:
        """Append the ids of new words; returns the words' numbers."""
        texts = [w.decode() for w in words]
        letters = np.array([w.isalpha() for w in texts], bool)
        numbers = np.empty(len(words), np.int64)
        for kind in (True, False):
            some = np.flatnonzero(letters == kind)
            if not len(some):
                continue
            ids, counts = self._ids_of([texts[k] for k in some.tolist()], kind)
            first, self.size = self.size, self.size + len(some)
            while self.size > len(self.count):
                self.keys = np.concatenate((self.keys, np.zeros_like(self.keys)), axis=1)
                self.begin, self.count = np.concatenate((self.begin, self.begin)), np.concatenate((self.count, self.count))
            while self.used + len(ids) > len(self.ids):
                self.ids = np.concatenate((self.ids, self.ids))
            self.ids[self.used : self.used + len(ids)] = ids
            self.begin[first : self.size] = self.used + np.cumsum(counts) - counts
            self.count[first : self.size] = counts
            self.used += len(ids)
            numbers[some] = np.arange(first, self.size)
        return numbers

    @staticmethod
    def _hash(a: np.ndarray, b: np.ndarray) -> np.ndarray:
        h = (a ^ (b * np.uint64(0x9E3779B97F4A7C15))) * np.uint64(0xD6E8FEB86659FD93)
        return (h ^ (h >> np.uint64(32))) * np.uint64(0xCA5A826395121157)

    def _place(self, numbers: np.ndarray) -> None:
        """Enter words into the slots by their keys, each in a free one at or after its own."""
        shift, mask = 64 - (len(self.slots).bit_length() - 1), len(self.slots) - 1
        slot = (self._hash(self.keys[0][numbers], self.keys[1][numbers]) >> np.uint64(shift)).astype(np.int64)
        while len(numbers):
            free = self.slots[slot] < 0
            self.slots[slot[free]] = numbers[free]  # of several for one slot the last stays
            left = self.slots[slot] != numbers
            numbers, slot = numbers[left], (slot[left] + 1) & mask

    def _look_up(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Numbers of the words with these keys, -1 for unknown ones."""
        out = np.full(len(a), -1, np.int64)
        shift, mask = 64 - (len(self.slots).bit_length() - 1), len(self.slots) - 1
        slot = (self._hash(a, b) >> np.uint64(shift)).astype(np.int64)
        number = self.slots[slot].astype(np.int64)
        same = (number >= 0) & (self.keys[0][number] == a) & (self.keys[1][number] == b)
        out[same] = number[same]
        open_ = np.flatnonzero(~same & (number >= 0))
        while len(open_):
            slot[open_] = (slot[open_] + 1) & mask
            number = self.slots[slot[open_]].astype(np.int64)
            same = (number >= 0) & (self.keys[0][number] == a[open_]) & (self.keys[1][number] == b[open_])
            out[open_[same]] = number[same]
            open_ = open_[~same & (number >= 0)]
        return out

    def _numbers(self, raw: np.ndarray, start: np.ndarray, size: np.ndarray) -> np.ndarray:
        """Numbers of the words at ``start`` of the given sizes, learning new ones; ``raw`` has 16 bytes to spare."""
        eight = np.ndarray((len(raw) - 8,), "<u8", raw.data, strides=(1,))
        short = size <= 15
        at, n = start[short], size[short].astype(np.uint64)
        a = eight[at] & _LOW[np.minimum(n, np.uint64(8))]
        b = (eight[at + 8] & _LOW[np.maximum(n, np.uint64(8)) - np.uint64(8)]) | (n << np.uint64(56))
        found = self._look_up(a, b)
        unknown = np.flatnonzero(found < 0)
        if len(unknown):
            order = unknown[np.lexsort((a[unknown], b[unknown]))]
            pick = order[np.append(True, (np.diff(a[order]) != 0) | (np.diff(b[order]) != 0))]
            numbers = self._add([raw[i : i + k].tobytes() for i, k in zip(at[pick].tolist(), n[pick].tolist())])
            self.keys[0][numbers], self.keys[1][numbers] = a[pick], b[pick]
            if 2 * self.size > len(self.slots):
                self.slots = np.full(1 << (2 * self.size).bit_length(), -1, np.int32)
                numbers = np.flatnonzero(self.keys[1][: self.size])  # long words have no key
            self._place(numbers)
            found[unknown] = self._look_up(a[unknown], b[unknown])
        out = np.empty(len(start), np.int64)
        out[short] = found
        rest = np.flatnonzero(~short)
        words = [raw[i : i + k].tobytes() for i, k in zip(start[rest].tolist(), size[rest].tolist())]
        new = sorted(set(words).difference(self.long))
        if new:
            self.long.update(zip(new, self._add(new).tolist()))
        out[rest] = [self.long[w] for w in words]
        return out

    @staticmethod
    def _kind(text: str) -> tuple[bytes, bool] | None:
        """Lower-cased bytes, and whether stops and commas are words of their own; None if the text is to be encoded whole."""
        raw = text.encode()
        if len(raw.translate(None, SUSPECT)) < len(raw) and (RARE_SPACE.search(text) or "Σ" in text or "İ" in text):
            return None
        low = text.lower()
        raw = low.encode()
        odd = raw.translate(None, PLAIN_BYTES) or any(p in raw for p in PAIRS)
        return raw, not (odd and BESIDE.search(low))

    def _many(self, texts: list[bytes], points: bool) -> list[np.ndarray]:
        raw = np.frombuffer(b"\n".join([*texts, bytes(16)]), np.uint8)
        kind = (_POINTS if points else _SPACES)[raw]
        kind[-17:] = 0
        word = np.zeros(len(raw) + 2, bool)
        np.equal(kind, 1, out=word[1:-1])
        alone = kind == 2
        start = np.flatnonzero(alone | (word[1:-1] & ~word[:-2]))
        last = np.flatnonzero(alone | (word[1:-1] & ~word[2:]))
        number = self._numbers(raw, start, last - start + 1)
        counts = self.count[number]
        stop = np.cumsum(counts)
        total = int(stop[-1]) if len(stop) else 0
        ids = self.ids[np.repeat(self.begin[number] - stop + counts, counts) + np.arange(total)]
        ends = np.cumsum([len(t) + 1 for t in texts])
        upto = np.concatenate(([0], stop))[np.searchsorted(start, ends[:-1])]
        return np.split(ids, upto)

    def encode(self, texts: list[str | None]) -> list[np.ndarray]:
        """The ids of each text."""
        if self.size > KEPT:
            self._forget()
        out: list[np.ndarray] = [np.zeros(0, "<u4")] * len(texts)
        groups: dict[bool, list[tuple[int, bytes]]] = {True: [], False: []}
        for k, text in enumerate(texts):
            if text:
                kind = self._kind(text)
                if kind is None:
                    out[k] = self.plain(text)
                else:
                    groups[kind[1]].append((k, kind[0]))
        for points, members in groups.items():
            if members:
                for (k, _), ids in zip(members, self._many([raw for _, raw in members], points)):
                    out[k] = ids
        return out


_ENCODERS: dict[str, WordEncoder] = {}


def _encoder(path: str) -> WordEncoder:
    """One for each worker process, kept between its tasks."""
    if path not in _ENCODERS:
        _ENCODERS[path] = WordEncoder(path)
    return _ENCODERS[path]


def write_tokens(docs: DataFrame, tokenizer_path: str, folder: str, *, id_col: str = "doc_id", text_col: str = "text", end_id: int = 1, bits: bool = True) -> DataFrame:
    """Write the files; returns the manifest (path, task, seq, n_docs, n_ids)."""

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import uuid

        encoder, own, seq = _encoder(tokenizer_path), uuid.uuid4().hex, 0
        end = np.asarray([end_id], "<u4")
        doc_ids, lengths, parts, total = [], [], [], 0

        def flush() -> pa.RecordBatch:
            nonlocal doc_ids, lengths, parts, total, seq
            url = f"{folder}/{own}-{seq:05d}.planes"
            planefile.put(url, planefile.encode(doc_ids, lengths, np.concatenate(parts), bits))
            row = pa.RecordBatch.from_pydict({"path": [url], "task": pa.array([task], pa.int32()), "seq": pa.array([seq], pa.int32()), "n_docs": pa.array([len(doc_ids)], pa.int64()), "n_ids": pa.array([total], pa.int64())})
            doc_ids, lengths, parts, total, seq = [], [], [], 0, seq + 1
            return row

        from pyspark import TaskContext

        task = TaskContext.get().partitionId()
        for batch in batches:
            for i in range(0, batch.num_rows, 256):
                piece = batch.slice(i, 256)
                for doc, ids in zip(piece.column(0).to_pylist(), encoder.encode(piece.column(1).to_pylist())):
                    doc_ids.append(doc)
                    lengths.append(len(ids) + 1)
                    parts += [ids, end]
                    total += lengths[-1]
                    if total >= FILE_IDS:
                        yield flush()
        if doc_ids:
            yield flush()

    spark = docs.sparkSession
    parts = max(spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")))
    ordered = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).repartitionByRange(parts, F.col("doc_id").asc_nulls_first()).sortWithinPartitions(F.col("doc_id").asc_nulls_first(), "text")
    return ordered.mapInArrow(write, "path string, task int, seq int, n_docs long, n_ids long")


def read_tokens(manifest: DataFrame) -> DataFrame:
    """(doc_id, start, n_tokens, ids_crc32) of every document, from the files alone."""

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for url, first in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                f = planefile.PlaneFile(planefile.get(url))
                stop = np.cumsum(f.lengths, dtype=np.int64)
                begin = stop - f.lengths
                crc = np.empty(len(stop), np.int64)
                have, at = np.zeros(0, "<u4"), 0  # ids from ``at`` on
                block = 0
                for k, (a, b) in enumerate(zip(begin.tolist(), stop.tolist())):
                    if at + len(have) < b:
                        new = [have[a - at :]]
                        at, size = a, len(new[0])
                        while at + size < b:
                            new.append(f.block(block).astype("<u4"))
                            size += len(new[-1])
                            block += 1
                        have = np.concatenate(new)
                    crc[k] = zlib.crc32(have[a - at : b - at])
                ids = pa.array(f.doc_ids, mask=~f.known)
                yield pa.RecordBatch.from_pydict({"doc_id": ids, "start": begin + first, "n_tokens": f.lengths.astype(np.int64), "ids_crc32": crc})

    spark = manifest.sparkSession
    before = W.orderBy("task", "seq").rowsBetween(W.unboundedPreceding, -1)  # one row a file of FILE_IDS ids
    placed = manifest.select("path", F.coalesce(F.sum("n_ids").over(before), F.lit(0)).alias("first"))
    tasks = max(spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")))
    return placed.repartition(tasks, "path").mapInArrow(read, "doc_id long, start long, n_tokens long, ids_crc32 long")


def tokenize_corpus(docs: DataFrame, tokenizer_path: str, *, folder: str | None = None, id_col: str = "doc_id", text_col: str = "text", end_id: int = 1, bits: bool = True) -> DataFrame:
    folder = folder or new_folder(docs.sparkSession, "tokens")
    return read_tokens(materialize(write_tokens(docs, tokenizer_path, folder, id_col=id_col, text_col=text_col, end_id=end_id, bits=bits), "tokens-manifest"))

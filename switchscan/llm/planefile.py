"""A file of token ids, stored as shuffled planes.

Ids are cut into blocks of ``BLOCK``. A block is transposed into planes (plane k
holds bit k, or byte k, of every id), each plane is compressed by zstandard on
its own, and a chunk index at the end says where every block and plane lies, so
any range of ids is read without the rest. Layout:

    planes of block 0, planes of block 1, ..., documents, index, tail

documents: zstandard of int64 ids, uint32 lengths, and a bit for each document
whose id is not null (first document in the highest bit); index: for each block
uint64 offset, uint32 ids, then uint32 length of each plane; tail: ``TAIL``.
"""

from __future__ import annotations

import os
import struct
import uuid

import numpy as np
import zstandard

BLOCK = 1 << 16
MAGIC = b"PLNSHUF2"
#: documents, blocks, ids, bytes an id, planes, 1 for bit planes, offset of documents, offset of index, magic
TAIL = struct.Struct("<QQQIIIQQ8s")


def split_planes(ids: np.ndarray, bits: bool) -> list[bytes]:
    raw = ids.view(np.uint8).reshape(len(ids), ids.itemsize)
    columns = [np.ascontiguousarray(raw[:, k]) for k in range(ids.itemsize)]
    if not bits:
        return [c.tobytes() for c in columns]
    return [np.packbits(c & np.uint8(1 << b)).tobytes() for c in columns for b in range(8)]


def join_planes(planes: list[bytes], n: int, itemsize: int, bits: bool) -> np.ndarray:
    raw = np.zeros((n, itemsize), np.uint8)
    if not bits:
        for k, p in enumerate(planes):
            raw[:, k] = np.frombuffer(p, np.uint8)
    else:
        for k in range(itemsize):
            column = np.zeros(n, np.uint8)
            for b in range(8):
                column |= np.unpackbits(np.frombuffer(planes[8 * k + b], np.uint8), count=n) << b
            raw[:, k] = column
    return raw.reshape(-1).view(f"<u{itemsize}")


def encode(doc_ids: list[int | None], lengths: list[int], ids: np.ndarray, bits: bool = True, level: int = 3) -> bytes:
    """The bytes of a file; ``ids`` is uint16 where all fit, else uint32."""
    small = not len(ids) or int(ids.max()) < 1 << 16
    ids = np.ascontiguousarray(ids, dtype="<u2" if small else "<u4")
    press = zstandard.ZstdCompressor(level=level)
    out, index, at = [], [], 0
    planes = ids.itemsize * (8 if bits else 1)
    for i in range(0, len(ids), BLOCK):
        block = ids[i : i + BLOCK]
        parts = [press.compress(p) for p in split_planes(block, bits)]
        index.append(struct.pack(f"<QI{planes}I", at, len(block), *map(len, parts)))
        out += parts
        at += sum(map(len, parts))
    known = np.array([d is not None for d in doc_ids], bool)
    docs = press.compress(np.array([d or 0 for d in doc_ids], "<i8").tobytes() + np.asarray(lengths, "<u4").tobytes() + np.packbits(known).tobytes())
    tail = TAIL.pack(len(doc_ids), len(index), len(ids), ids.itemsize, planes, int(bits), at, at + len(docs), MAGIC)
    return b"".join([*out, docs, *index, tail])


class PlaneFile:
    """Reads such a file from its bytes."""

    def __init__(self, data: bytes):
        self.data = memoryview(data)
        n_docs, n_blocks, self.n_ids, self.itemsize, planes, bits, docs_at, index_at, magic = TAIL.unpack(self.data[-TAIL.size :])
        if magic != MAGIC:
            raise ValueError("not a plane file")
        self.bits = bool(bits)
        raw = zstandard.ZstdDecompressor().decompress(self.data[docs_at:index_at], max_output_size=12 * n_docs + (n_docs + 7) // 8)
        self.doc_ids = np.frombuffer(raw, "<i8", n_docs)
        self.lengths = np.frombuffer(raw, "<u4", n_docs, offset=8 * n_docs)
        self.known = np.unpackbits(np.frombuffer(raw, np.uint8, offset=12 * n_docs), count=n_docs).astype(bool)
        row = struct.Struct(f"<QI{planes}I")
        self.index = [row.unpack_from(self.data, index_at + i * row.size) for i in range(n_blocks)]

    def block(self, i: int) -> np.ndarray:
        at, n, *sizes = self.index[i]
        expand, planes = zstandard.ZstdDecompressor(), []
        for size in sizes:
            planes.append(expand.decompress(self.data[at : at + size], max_output_size=n))
            at += size
        return join_planes(planes, n, self.itemsize, self.bits)

    def ids(self, first: int, last: int) -> np.ndarray:
        """Ids first to last - 1, from the blocks that hold them."""
        if first >= last:
            return np.zeros(0, f"<u{self.itemsize}")
        a, b = first // BLOCK, (last - 1) // BLOCK
        got = np.concatenate([self.block(i) for i in range(a, b + 1)])
        return got[first - a * BLOCK : last - a * BLOCK]


def _store(url: str):
    """(pyarrow file system, path) of a URL; None and the path for local and shared mounts."""
    if url.startswith("file:"):
        return None, "/" + url[5:].lstrip("/")
    if "://" not in url:
        return None, url
    from pyarrow import fs

    return fs.FileSystem.from_uri(url)


def put(url: str, data: bytes) -> None:
    """Written whole or not at all."""
    store, path = _store(url)
    if store is not None:
        with store.open_output_stream(path) as f:
            f.write(data)
        return
    os.makedirs(os.path.dirname(path), exist_ok=True)
    own = f"{path}.{uuid.uuid4().hex}"
    with open(own, "wb") as f:
        f.write(data)
    os.replace(own, path)


def get(url: str) -> bytes:
    store, path = _store(url)
    if store is not None:
        with store.open_input_file(path) as f:
            return f.read()
    with open(path, "rb") as f:
        return f.read()

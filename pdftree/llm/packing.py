"""Cost-balanced packing of token streams into fixed-length sequences.

Every task tokenises its documents and packs them block by block (a block holds a bounded number of tokens), so
nothing is shuffled and a lost task is simply run again. Inside a block, documents are cut at the sequence length;
the pieces, longest first, go to the sequence of lowest cost (linear plus quadratic attention cost of the pieces in it)
among those with room for them. A piece that fits nowhere fills the roomiest sequence and its rest goes on. The
sequences of a block are as many full ones as its tokens fill, and the remainder is held by sequences whose
lengths are powers of two, so that no padding is left.

Defined results: null text is empty and still gives the closing id; repeated rows are packed each on their own; a
null id stays null; extra columns are left alone.
"""

from __future__ import annotations

import base64
import heapq
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

SCHEMA = "doc_id bigint, start bigint, length bigint, ids_crc32 bigint, doc_tokens bigint, sequence_id bigint, offset bigint, sequence_tokens bigint, cost double"


class BytePairTokenizer:
    """Ids of a byte-level BPE file, by the faster of two libraries that agree on them.

    The ranks file gives the same ids as the tokenizer file except where a text spells a special token; such
    texts, and files without a ranks twin, go to the tokenizer itself.
    """

    def __init__(self, path: str):
        import os

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.slow = Tokenizer.from_file(path)
        self.fast, self.special = None, ()
        ranks = path.removesuffix(".json") + ".tiktoken"
        if path.endswith(".json") and os.path.exists(ranks):
            import json

            from pdftree import _tokenizer_assets
            import tiktoken

            with open(ranks, "rb") as f:
                merges = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
            self.fast = tiktoken.Encoding("ranks", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=merges, special_tokens={})
            with open(path, encoding="utf-8") as f:
                self.special = tuple(t["content"] for t in json.load(f).get("added_tokens", []))

    def ids(self, text: str) -> np.ndarray:
        if self.fast is not None and not any(t in text for t in self.special):
            return np.array(self.fast.encode_ordinary(text), np.uint32)
        return np.array(self.slow.encode(text, add_special_tokens=False).ids, np.uint32)

    def count(self, text: str) -> int:
        return len(self.ids(text))


def capacities(tokens: int, length: int) -> list[int]:
    """Sequence lengths that tokens fill exactly: full ones, then powers of two."""
    rest = tokens % length
    return [length] * (tokens // length) + [1 << b for b in range(length.bit_length(), -1, -1) if rest >> b & 1]


def assign(sizes: list[int], length: int, linear: float, quadratic: float) -> list[tuple[int, int, int, int, int]]:
    """Pieces (document, start, length, sequence, offset) for documents of the given sizes; fills every sequence."""
    caps = capacities(sum(sizes), length)
    out, queue, full = [], [], 0
    for doc, size in enumerate(sizes):
        for start in range(0, size - length + 1, length):
            out.append((doc, start, length, full, 0))
            full += 1
        if size % length:
            queue.append((size % length, doc, size - size % length))
    queue.sort(key=lambda x: (-x[0], x[1]))
    room: list[list[tuple[float, int]]] = [[] for _ in range(length + 1)]  # by remaining capacity, cheapest first
    best = np.full(length + 1, np.inf)
    for seq in range(full, len(caps)):
        room[caps[seq]].append((0.0, seq))
    for cap, heap in enumerate(room):
        if heap:
            best[cap] = 0.0
    for size, doc, start in queue:
        while size:
            cap = size + int(np.argmin(best[size:]))
            if best[cap] == np.inf:
                cap = int(np.flatnonzero(best < np.inf)[-1])
            part = min(size, cap)
            cost, seq = heapq.heappop(room[cap])
            best[cap] = room[cap][0][0] if room[cap] else np.inf
            out.append((doc, start, part, seq, caps[seq] - cap))
            start, size, left = start + part, size - part, cap - part
            if left:
                heapq.heappush(room[left], (cost + linear * part + quadratic * part * part, seq))
                best[left] = room[left][0][0]
    return out


def _packer(path: str, length: int, block_tokens: int, linear: float, quadratic: float):
    def flush(ids: list, docs: list[np.ndarray], first: int) -> tuple[pa.RecordBatch, int]:
        pieces = assign([len(d) for d in docs], length, linear, quadratic)
        doc, start, size, seq, offset = (np.array(c, np.int64) for c in zip(*pieces, strict=True))
        crc = [zlib.crc32(docs[d][s : s + n].astype("<u4").tobytes()) for d, s, n in zip(doc, start, size, strict=True)]
        whole, cost = np.bincount(seq, size).astype(np.int64), np.bincount(seq, linear * size + quadratic * size * size)
        columns = [pa.array(ids, pa.int64()).take(pa.array(doc)), start, size, pa.array(crc, pa.int64()), np.array([len(d) for d in docs], np.int64)[doc], seq + first, offset, whole[seq], cost[seq]]
        return pa.RecordBatch.from_arrays([pa.array(c) for c in columns], names=[x.split()[0] for x in SCHEMA.split(", ")]), first + len(whole)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokenizer = BytePairTokenizer(path)
        first = TaskContext.get().partitionId() << 36
        ids, docs, held = [], [], 0
        for batch in batches:
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                ids.append(doc_id)
                docs.append(np.append(tokenizer.ids(text.as_py() or ""), np.uint32(0)))
                held += len(docs[-1])
                if held >= block_tokens:
                    out, first = flush(ids, docs, first)
                    yield out
                    ids, docs, held = [], [], 0
        if docs:
            yield flush(ids, docs, first)[0]

    return run


def pack(docs: DataFrame, tokenizer_path: str, length: int = 1024, block_tokens: int = 4_000_000, linear: float = 1.0, quadratic: float = 1 / 1024) -> DataFrame:
    """One row a piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset, sequence_tokens, cost (of its sequence)."""
    rows = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string"))
    return rows.mapInArrow(_packer(tokenizer_path, length, block_tokens, linear, quadratic), SCHEMA)

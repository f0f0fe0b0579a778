"""Packing tokenised documents into fixed windows by multiway differencing.

Every document becomes token ids plus one end id.  Runs of a full window are cut off;
what is left of the documents, and some small cuts that even things out, are dealt to
windows by the largest differencing method for many parts: partial partitions are merged
two at a time, the fullest windows of one with the emptiest of the other, always taking the
two whose windows differ most.  The windows come out near-equal; whenever one exceeds the
capacity, the window count rises by one and the block is dealt again.

Blocks hold a bounded number of tokens of one input partition, so the whole operator is a
single pass without a shuffle, and memory does not depend on the input.

Defined results: a null text counts as empty (one piece, the end id alone); a null id stays
null; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import heapq
import zlib
from array import array
from collections.abc import Iterator
from itertools import islice

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

SCHEMA = (
    "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, "
    "sequence_id long, offset long, sequence_length long"
)
CAPACITY = 2048
END_ID = 1
#: Tokens of a block; the windows of a block number about BLOCK_TOKENS / capacity.
BLOCK_TOKENS = 1 << 19
#: Small cuts, one set per window of a block: they let differencing close the last gaps.
FINE_CUTS = (256, 128, 64, 32, 16, 8, 4)


#: Fixed value: how the vocabulary's tokenizer cuts normalised text.
PIECE = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"


def _byte_letters() -> dict[int, str]:
    """The printable stand-in of each byte in byte-level vocabularies."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    others = [b for b in range(256) if b not in set(plain)]
    return {b: chr(b) for b in plain} | {b: chr(256 + i) for i, b in enumerate(others)}


class _Known(dict):
    """Chunk to the bytes of its ids, made at first sight."""

    def __init__(self, make, items=()):
        super().__init__(items)
        self.make = make

    def __missing__(self, word: bytes) -> bytes:
        got = self[word] = self.make(word)
        return got


class WordTokenizer:
    """Ids of whole texts, by way of their space-separated chunks.

    The tokenizer drops white space and none of its steps looks across it, so a text's ids
    are those of its chunks in order; chunks repeat, so most come from a bounded cache.  A
    new chunk of Latin letters is cut here and looked up in the model piece by piece; any
    other chunk goes through the whole tokenizer.
    """

    def __init__(self, path: str, end_id: int = END_ID, keep: int = 400_000):
        import regex
        from tokenizers import Tokenizer

        self.full = Tokenizer.from_file(path)
        self.model = self.full.model
        self.pieces = regex.compile(PIECE).findall
        self.plain = regex.compile(r"[!-~\xa1-\xac\xae-\xff]+").fullmatch
        self.letters = _byte_letters()
        self.end = np.array([end_id], "<u4").tobytes()
        self.keep = keep
        self.known = _Known(self._ids)
        self.piece_ids: dict[str, bytes] = {}

    def _piece(self, piece: str) -> bytes:
        if len(self.piece_ids) >= self.keep:
            self.piece_ids.clear()
        shown = piece if piece.isascii() else "".join(map(self.letters.__getitem__, piece.encode()))
        got = self.piece_ids[piece] = array("I", [x.id for x in self.model.tokenize(shown)]).tobytes()
        return got

    def _ids(self, word: bytes) -> bytes:
        known = self.piece_ids
        low = word.decode("utf-8", "replace").lower()
        if word.isalpha():
            return known.get(low) or self._piece(low)
        if word[:-1].isalpha() and word[-1:] in b".,":  # the usual end of a clause
            head, last = low[:-1], low[-1]
            return (known.get(head) or self._piece(head)) + (known.get(last) or self._piece(last))
        text = word.decode("utf-8", "replace")
        if "<|" in text or not self.plain(text):
            return array("I", self.full.encode(text, add_special_tokens=False).ids).tobytes()
        return b"".join([known.get(x) or self._piece(x) for x in self.pieces(low)])

    def encode(self, texts: list[bytes]) -> list[np.ndarray]:
        out = []
        for text in texts:
            if len(self.known) >= self.keep:  # early entries are the frequent ones
                self.known = _Known(self._ids, islice(self.known.items(), self.keep // 3))
            out.append(np.frombuffer(b"".join(map(self.known.__getitem__, text.split())) + self.end, "<u4"))
        return out


def difference(sizes: list[int], parts: int) -> tuple[np.ndarray, np.ndarray]:
    """Deal `sizes` to `parts` windows by largest differencing: (window of each item, sums)."""
    n = len(sizes)
    left, right = [-1] * n, [-1] * n  # tree of merged windows over the items
    heap = [(-int(s), i, np.array([s], np.int64), np.array([i], np.int64)) for i, s in enumerate(sizes)]
    heapq.heapify(heap)
    serial = n
    while len(heap) > 1:
        _, _, va, na = heapq.heappop(heap)
        _, _, vb, nb = heapq.heappop(heap)
        clash = len(va) + len(vb) - parts
        if clash <= 0:  # the filled windows of one meet empty ones of the other
            v, nodes = np.concatenate((va, vb)), np.concatenate((na, nb))
        else:  # va, vb descend: the last `clash` of each face one another, fullest to emptiest
            keep_a, keep_b = len(va) - clash, len(vb) - clash
            mv = va[keep_a:] + vb[keep_b:][::-1]
            ids = np.arange(len(left), len(left) + clash)
            left.extend(na[keep_a:].tolist())
            right.extend(nb[keep_b:][::-1].tolist())
            v = np.concatenate((va[:keep_a], vb[:keep_b], mv))
            nodes = np.concatenate((na[:keep_a], nb[:keep_b], ids))
        order = np.argsort(-v, kind="stable")
        v, nodes = v[order], nodes[order]
        spread = v[0] - (v[-1] if len(v) == parts else 0)
        heapq.heappush(heap, (-int(spread), serial, v - (v[-1] if len(v) == parts else 0), nodes))
        serial += 1
    window = np.zeros(n, np.int64)
    for w, node in enumerate(heap[0][3].tolist() if heap else []):
        stack = [node]
        while stack:
            x = stack.pop()
            if x < n:
                window[x] = w
            else:
                stack += (left[x], right[x])
    return window, np.bincount(window, weights=np.array(sizes), minlength=parts).astype(np.int64)


def pack_block(lengths: list[int], capacity: int = CAPACITY) -> list[tuple[int, int, int, int, int]]:
    """Pieces (document, start, length, window, offset) of a block of document lengths."""
    out, rest, window = [], [], 0
    for d, n in enumerate(lengths):
        full = n // capacity
        for j in range(full):
            out.append((d, j * capacity, capacity, window, 0))
            window += 1
        if n % capacity:
            rest.append((d, full * capacity, n % capacity))
    total = sum(r[2] for r in rest)
    if total <= capacity:
        at = 0
        for d, start, n in rest:
            out.append((d, start, n, window, at))
            at += n
        return out
    wanted = [c for c in FINE_CUTS for _ in range(-(-total // capacity))]
    items, take = [], sorted(range(len(rest)), key=lambda i: rest[i][2])
    for i in take:  # the shortest remainders are cut first
        d, start, n = rest[i]
        while wanted and n > wanted[-1]:
            c = wanted.pop()
            items.append((d, start, c))
            start, n = start + c, n - c
        items.append((d, start, n))
    parts = -(-total // capacity)
    while True:
        dealt, sums = difference([x[2] for x in items], parts)
        if sums.max() <= capacity:
            break
        parts += 1
    at = [0] * parts
    joined: dict[tuple[int, int], list[int]] = {}
    for (d, start, n), w in sorted(zip(items, dealt.tolist())):
        last = joined.get((d, w))
        if last and last[1] + last[2] == start:  # neighbouring cuts that met again
            last[2] += n
        else:
            joined[d, w] = last = [d, start, n, w]
            out.append(last)
    final = []
    for x in out:
        if isinstance(x, tuple):
            final.append(x)
        else:
            d, start, n, w = x
            final.append((d, start, n, window + w, at[w]))
            at[w] += n
    return final


def _packer(path: str, capacity: int, end_id: int, block_tokens: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = WordTokenizer(path, end_id)
        base = TaskContext.get().partitionId() << 36
        ids, docs, held, used = [], [], 0, 0

        def flush():
            nonlocal used
            pieces = pack_block([len(x) for x in docs], capacity)
            lengths = np.zeros(1 + max((p[3] for p in pieces), default=-1), np.int64)
            for p in pieces:
                lengths[p[3]] += p[2]
            cols = [
                pa.array([ids[p[0]] for p in pieces], pa.int64()),
                pa.array([p[1] for p in pieces], pa.int64()),
                pa.array([p[2] for p in pieces], pa.int64()),
                pa.array([zlib.crc32(docs[p[0]][p[1] : p[1] + p[2]].tobytes()) for p in pieces], pa.int64()),
                pa.array([len(docs[p[0]]) for p in pieces], pa.int64()),
                pa.array([base + used + p[3] for p in pieces], pa.int64()),
                pa.array([p[4] for p in pieces], pa.int64()),
                pa.array([int(lengths[p[3]]) for p in pieces], pa.int64()),
            ]
            used += len(lengths)
            return pa.RecordBatch.from_arrays(cols, names=[x.split()[0] for x in SCHEMA.split(", ")])

        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                keys = part.column(0).to_pylist()
                for key, coded in zip(keys, coder.encode([t or b"" for t in part.column(1).to_pylist()])):
                    ids.append(key)
                    docs.append(coded)
                    held += len(coded)
                    if held >= block_tokens:
                        yield flush()
                        ids, docs, held = [], [], 0
        if docs:
            yield flush()

    return run


def pack(
    docs: DataFrame,
    tokenizer_path: str | None = None,
    capacity: int = CAPACITY,
    end_id: int = END_ID,
    block_tokens: int = BLOCK_TOKENS,
    id_col: str = "doc_id",
    text_col: str = "text",
) -> DataFrame:
    """One row per piece; a sequence's pieces lie one after another from offset 0."""
    if tokenizer_path is None:
        from streamcut import _tokenizer_assets

        tokenizer_path = _tokenizer_assets.path("word_bpe_49k.json")
    narrow = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").cast("binary").alias("text"))
    return narrow.mapInArrow(_packer(tokenizer_path, capacity, end_id, block_tokens), SCHEMA)

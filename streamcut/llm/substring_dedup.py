"""Removal of repeated passages by recompression.

Rounds rename a text's words into ever longer symbols.  A round first replaces every maximal
run of one symbol by one symbol, then joins neighbours whose symbols fall to opposite sides
of that round's split of all symbols.  A name is a hash of what it stands for, so it is global
from the start: equal substrings get equal symbols wherever they stand, apart from a margin
at their two ends, and no round needs an exchange.

Every window of `WINDOW` words has, at each level, the symbols that depend on its own words
only (its interior).  Its anchor is the highest-level interior symbol of least hash that
begins in its middle, so equal windows have equal anchors at the same place, and most
neighbouring windows share one; windows that do form one range.  A window without such a
symbol (within a long run of one word) is its own anchor.

1. Anchors, named by their symbol's surroundings, that occur once in the whole corpus rule out
   all their windows.
2. Occurrences of a shared symbol whose ranges are equal as well are repeats as a whole.
3. Where ranges of a shared symbol differ (the ends of a repeat), the windows themselves are
   compared; a class of equal ranges is represented by one of its members there.

Every comparison counts with partial sums before the exchange, so a passage that a third of
the documents hold is never gathered in one task; a document gets back only its own list.

Defined results: a null text has no words; a text shorter than a window keeps all words;
repeated rows are repeats of one another; an empty table gives no rows; a null id stays null;
other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import SharedTables, hash_words, mix, new_cache

WINDOW, ROUNDS = 35, 3
_P = 0x9E3779B97F4A7C15
_P_INVERSE = pow(_P, -1, 1 << 64)
_U = np.uint64


def _salt(x: int) -> np.uint64:
    return _U((x + 1) * 0xD1342543DE82EF95 & (1 << 64) - 1)


def _least(values: np.ndarray, lo: np.ndarray, hi: np.ndarray, longest: int) -> np.ndarray:
    """Index of the first least value in each [lo, hi), by a table of doubling spans."""
    if not len(lo):
        return np.empty(0, np.int64)
    tables = [np.arange(len(values))]
    while 2 << len(tables) - 1 <= longest and len(tables[-1]) > (1 << len(tables) - 1):
        half, t = 1 << len(tables) - 1, tables[-1]
        a, b = t[:-half], t[half:]
        tables.append(np.where(values[a] <= values[b], a, b))
    power = np.frexp((hi - lo).astype(float))[1] - 1
    out = np.empty(len(lo), np.int64)
    for j, t in enumerate(tables):
        at = power == j
        a, b = t[lo[at]], t[hi[at] - (1 << j)]
        out[at] = np.where(values[a] <= values[b], a, b)
    return out


class Parsed:
    """Anchor occurrences of the windows of a batch of documents (words concatenated)."""

    def __init__(self, words: np.ndarray, bounds: np.ndarray, window: int = WINDOW, rounds: int = ROUNDS):
        self.window, self.bounds = window, bounds
        self.words = words
        doc = np.repeat(np.arange(len(bounds) - 1), np.diff(bounds))
        starts = np.arange(max(0, len(words) - window + 1))
        starts = starts[doc[starts] == doc[starts + window - 1]] if len(starts) else starts
        n = len(starts)
        left, right, live = starts, starts + window, np.arange(n)
        sym, begin, owner = words, np.arange(len(words)), doc
        for r in range(rounds):
            # runs: the outermost ones of an interior may reach beyond the window
            new = np.ones(len(sym), bool)
            new[1:] = (sym[1:] != sym[:-1]) | (owner[1:] != owner[:-1])
            run_of = np.cumsum(new) - 1
            heads = np.nonzero(new)[0]
            length = np.diff(np.append(heads, len(sym)))
            sym, begin, owner = sym[heads], begin[heads], owner[heads]
            sym = np.where(length > 1, mix(sym * _U(_P) + length.astype(_U)), sym)
            left, right = run_of[left] + 1, run_of[right - 1]
            ok = left < right
            live, left, right = live[ok], left[ok], right[ok]
            # pairs: an outermost symbol may be joined with one beyond
            side = (mix(sym ^ _salt(r)) & _U(1)).astype(bool)  # True: right part
            joins = np.zeros(len(sym), bool)  # joined with the symbol before
            joins[1:] = side[1:] & ~side[:-1] & (owner[1:] == owner[:-1])
            left = left + side[left]
            right = right - ~side[right - 1]
            ok = left < right
            live, left, right = live[ok], left[ok], right[ok]
            heads = np.nonzero(~joins)[0]
            pair_of = np.cumsum(~joins) - 1
            two = np.zeros(len(sym), bool)
            two[:-1] = joins[1:]
            after = np.append(sym[1:], _U(0))
            sym = np.where(two, mix(mix(sym * _U(_P) + _salt(r)) + after), sym)[heads]
            begin, owner = begin[heads], owner[heads]
            left, right = pair_of[left], pair_of[right - 1] + 1
        margin = window // 5
        lo = np.maximum(left, np.searchsorted(begin, starts[live] + margin))
        hi = np.minimum(right, np.searchsorted(begin, starts[live] + window - margin))
        ok = lo < hi
        live, pick = live[ok], _least(mix(sym), lo[ok], hi[ok], window)
        level, place = np.zeros(n, np.int64), starts.copy()
        level[live], place[live] = 1, begin[pick]
        # windows with one anchor occurrence
        code = level * (len(words) + 1) + place
        order = np.lexsort((starts, code, doc[starts])) if n else np.empty(0, np.int64)
        edge = np.ones(n, bool)
        if n:
            c, d = code[order], doc[starts][order]
            edge[1:] = (c[1:] != c[:-1]) | (d[1:] != d[:-1])
        first = np.nonzero(edge)[0]
        last = np.append(first[1:], n) - 1
        self.first_start, self.last_start = starts[order[first]], starts[order[last]]
        self.place, inner = place[order[first]], level[order[first]] == 1
        # The name: the symbol with the words around it that every such window holds; windows
        # without an interior symbol in their middle are named by all their words.
        self.key = self.content(
            np.where(inner, self.place - margin, self.first_start), np.where(inner, self.place + margin, self.first_start + window)
        )
        self.occ_doc = doc[self.first_start] if n else np.empty(0, np.int64)
        self.occ_bounds = np.searchsorted(self.occ_doc, np.arange(len(bounds)))

    def _powers(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        up, down = np.full(n + 1, _U(_P)), np.full(n + 1, _U(_P_INVERSE))
        up[0] = down[0] = _U(1)
        return np.cumprod(up, dtype=_U), np.cumprod(down, dtype=_U)

    def content(self, begin: np.ndarray, end: np.ndarray, seed: int = 0) -> np.ndarray:
        """Hash of the words in each [begin, end)."""
        up, down = self._powers(len(self.words))
        h = mix(self.words + _U(seed)) if seed else self.words
        total = np.concatenate(([_U(0)], np.cumsum(h * down[:-1], dtype=_U)))
        return mix((total[end] - total[begin]) * up[begin] + (end - begin).astype(_U))

    def ranges(self) -> np.ndarray:
        """Name of each occurrence's whole range, its place in it included."""
        body = self.content(self.first_start, self.last_start + self.window)
        return mix(body + (self.place - self.first_start).astype(_U) * _U(_P) + (self.last_start - self.first_start).astype(_U))


def _word_batches(part: pa.RecordBatch, column: int, cache):
    """(word lists, hashes, bounds) of the texts of a slice."""
    lists = [(t or b"").split() for t in part.column(column).to_pylist()]
    bounds = np.concatenate(([0], np.cumsum([len(x) for x in lists]))).astype(np.int64)
    hashes = [hash_words(x, cache) for x in lists]
    return lists, np.concatenate(hashes) if hashes else np.empty(0, _U), bounds


def _slices(batch: pa.RecordBatch, column: int, most_bytes: int = 4 << 20) -> Iterator[pa.RecordBatch]:
    """Slices of whole rows with about `most_bytes` of text."""
    at = size = 0
    for i, n in enumerate(pa.compute.binary_length(batch.column(column)).to_pylist()):
        size += n or 0
        if size >= most_bytes:
            yield batch.slice(at, i + 1 - at)
            at, size = i + 1, 0
    if at < batch.num_rows:
        yield batch.slice(at)


PARSED = "uid long, doc_id long, n_words long, all_sha256 string, occ array<struct<key:long,body:long,j:int>>"


def _parse(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    import pyarrow.compute  # noqa: F401  binds pa.compute

    cache = new_cache()
    for batch in batches:
        for part in _slices(batch, 2):
            lists, words, bounds = _word_batches(part, 2, cache)
            p = Parsed(words, bounds)
            j = np.arange(len(p.key)) - p.occ_bounds[p.occ_doc] if len(p.key) else np.empty(0, np.int64)
            struct = pa.StructArray.from_arrays(
                [pa.array(p.key.view(np.int64)), pa.array(p.ranges().view(np.int64)), pa.array(j.astype(np.int32))], names=["key", "body", "j"]
            )
            cols = [
                part.column(0), part.column(1), pa.array(np.diff(bounds), pa.int64()),
                pa.array([hashlib.sha256(b" ".join(x)).hexdigest() for x in lists]),
                pa.ListArray.from_arrays(pa.array(p.occ_bounds.astype(np.int32)), struct),
            ]
            yield pa.RecordBatch.from_arrays(cols, names=["uid", "doc_id", "n_words", "all_sha256", "occ"])


WINDOWS = "w1 long, w2 long, uid long, pos int"


def _windows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The windows of the occurrences that a document was asked to show."""
    import pyarrow.compute  # noqa: F401

    cache = new_cache()
    for batch in batches:
        for part in _slices(batch, 1):
            _, words, bounds = _word_batches(part, 1, cache)
            p = Parsed(words, bounds)
            begin, uid = [], []
            for d, (u, show) in enumerate(zip(part.column(0).to_pylist(), part.column(2).to_pylist())):
                for j in sorted(set(show or ())):
                    o = p.occ_bounds[d] + j
                    begin.append(np.arange(p.first_start[o], p.last_start[o] + 1))
                    uid.append(np.full(len(begin[-1]), u))
            if not begin:
                continue
            at, uid = np.concatenate(begin), np.concatenate(uid)
            pos = at - bounds[np.searchsorted(bounds, at, side="right") - 1]
            hashes = [pa.array(p.content(at, at + WINDOW, seed).view(np.int64)) for seed in (0, 77)]
            yield pa.RecordBatch.from_arrays([*hashes, pa.array(uid), pa.array(pos.astype(np.int32))], names=["w1", "w2", "uid", "pos"])


CUT = "doc_id long, n_words long, n_removed long, kept_sha256 string"


def _cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Documents without the words that repeated windows cover."""
    import pyarrow.compute  # noqa: F401

    cache = new_cache()
    for batch in batches:
        for part in _slices(batch, 1):
            lists, words, bounds = _word_batches(part, 1, cache)
            p, removed, digests = Parsed(words, bounds), [], []
            for d, (whole, pos) in enumerate(zip(part.column(2).to_pylist(), part.column(3).to_pylist())):
                n, base = len(lists[d]), bounds[d]
                cover = np.zeros(n + 1, np.int64)
                o = p.occ_bounds[d] + np.array(sorted(set(whole or ())), np.int64)
                np.add.at(cover, p.first_start[o] - base, 1)
                np.add.at(cover, p.last_start[o] + WINDOW - base, -1)
                i = np.array(sorted(set(pos or ())), np.int64)
                np.add.at(cover, i, 1)
                np.add.at(cover, i + WINDOW, -1)
                gone = np.cumsum(cover)[:n] > 0
                removed.append(int(gone.sum()))
                digests.append(hashlib.sha256(b" ".join([w for w, g in zip(lists[d], gone.tolist()) if not g])).hexdigest())
            cols = [part.column(4), pa.array(np.diff(bounds), pa.int64()), pa.array(removed, pa.int64()), pa.array(digests)]
            yield pa.RecordBatch.from_arrays(cols, names=["doc_id", "n_words", "n_removed", "kept_sha256"])


def cut_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: its words, how many go, and the digest of what is kept."""
    kept = SharedTables(docs.sparkSession, "substring")
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").cast("binary").alias("text"))
    rows = rows.select(F.xxhash64("doc_id", "text").alias("uid"), "doc_id", "text")

    parsed = kept.put("parsed", rows.mapInArrow(_parse, PARSED))
    base = kept.put("base", parsed.drop("occ"))
    occ = parsed.select("uid", F.explode("occ").alias("o")).select("uid", "o.key", "o.body", "o.j")
    shared = kept.put("shared-keys", occ.groupBy("key").agg(F.count("*").alias("n")).where("n > 1").select("key"))
    occ = kept.put("shared", occ.join(shared, "key"))  # both sides as dealt, so a hot key can be split
    kept.drop("parsed")

    classes = occ.groupBy("key", "body").agg(F.count("*").alias("n"), F.min(F.struct("uid", "j")).alias("rep"))
    classes = kept.put("classes", classes)
    several = kept.put("several", classes.groupBy("key").agg(F.count("*").alias("m")))
    classes = kept.put("ranked", classes.join(several, "key"))
    status = occ.join(classes, ["key", "body"]).select(
        "uid", "j", (F.col("n") > 1).alias("whole"),
        ((F.col("m") > 1) & ((F.col("n") == 1) | ((F.col("rep.uid") == F.col("uid")) & (F.col("rep.j") == F.col("j"))))).alias("show"),
    ).where("whole or show")
    asked = status.groupBy("uid").agg(
        F.collect_list(F.when(F.col("whole"), F.col("j"))).alias("whole"), F.collect_list(F.when(F.col("show"), F.col("j"))).alias("show")
    )
    held = kept.put("held", rows.join(asked, "uid").select("uid", "text", "show", "whole", "doc_id"))

    windows = kept.put("windows", held.where(F.size("show") > 0).select("uid", "text", "show").mapInArrow(_windows, WINDOWS))
    twice = windows.groupBy("w1", "w2").agg(F.count("*").alias("n")).where("n > 1").select("w1", "w2")
    found = windows.join(twice, ["w1", "w2"]).groupBy("uid").agg(F.collect_list("pos").alias("pos"))
    touched = held.join(found, "uid", "left").select("uid", "text", "whole", "pos", "doc_id")
    cut = touched.mapInArrow(_cut, CUT)
    rest = base.join(held.select("uid").distinct(), "uid", "left_anti").select(
        "doc_id", "n_words", F.lit(0).cast("long").alias("n_removed"), F.col("all_sha256").alias("kept_sha256")
    )
    return rest.union(cut)

"""Language-model scoring by context-tree weighting over binary-decomposed bytes.

A byte is eight binary decisions; a decision's node is the bits of its byte so far under the
last d bytes, for every depth d from 0 to `DEPTH`.  A node holds how often each bit followed
and gives a Krichevsky-Trofimov estimate; its block probability is closed in these counts.
Weighting mixes a node with the product of its children, from the deepest contexts up, which
fixes how much each depth counts in the prediction.  The counts of all nodes follow from
those of (DEPTH + 1)-byte strings, so training gathers those: tasks count them and Spark adds
them up.

The model stays a table.  Strings whose contexts end in the same `SHARED` bytes hold all nodes
of those contexts and lie in one partition; at most 2^16 strings share one such end.  The
partitions add up what the shallower nodes, a few ten thousand at most, have below them.  A
string's log probability is worked out in its partition.  The frequent strings' travel with
the tasks (a bounded list); all other strings of the documents, seen in training or not, are
joined.  A text's score is the sum, and does not depend on what travels.

Beside it stands the unigram base: add-one estimates over words and one end token.  The
frequent words travel with the tasks (a bounded list); all other words of a document are
joined with the vocabulary by hash.

Every counted string is kept, at one depth, whatever the size of the input.

Defined results: a null text counts as empty (one end token); a null id is read as an empty
id text; with no training documents every token is unknown; repeated rows score alike; an
empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import math
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import SharedTables, broadcast_if_small, hash_words, new_cache

DEPTH = 3
#: Contexts from this many bytes up lie in partitions, by their last bytes; the shallower ones are shared.
SHARED = 2
#: Frequent strings that travel with the tasks, at most; all others are joined.
HEAD_GRAMS = 1_000_000
#: Strings a partition of the model holds on average, at most; least number of partitions.
PART_GRAMS, LEAST_PARTS = 200_000, 8
#: Frequent words that travel with the tasks, at most; all others are joined.
HEAD_WORDS = 200_000
HELD_OUT, FOLDS = 2, 7
END_BYTE = 255
END_WORD = 0x1E2D3C4B5A69788
_WORDS, _GRAMS = 0, 1
_LN2, _LN10 = math.log(2.0), math.log(10.0)


def fold_of(key) -> int:
    return zlib.crc32(b"" if key is None else str(key).encode()) % FOLDS


def byte_grams(data: bytes) -> np.ndarray:
    """The (DEPTH + 1)-byte string that ends at each byte of a text and at its end mark."""
    a = np.frombuffer(bytes(DEPTH) + data + bytes([END_BYTE]), np.uint8).astype(np.uint32)
    n = len(data) + 1
    out = np.zeros(n, np.uint32)
    for i in range(DEPTH + 1):
        out = out << np.uint32(8) | a[i : i + n]
    return out


class _Counter:
    """Counts of numbers, merged by sorting whenever many have gathered."""

    def __init__(self, room: int = 1 << 21):
        self.held, self.size, self.room = [], 0, room
        self.keys, self.counts = np.empty(0, np.uint64), np.empty(0, np.int64)

    def add(self, keys: np.ndarray) -> None:
        self.held.append(keys)
        self.size += len(keys)
        if self.size >= self.room:
            self.merge()

    def merge(self) -> None:
        if self.held:
            new, n = np.unique(np.concatenate(self.held), return_counts=True)
            keys, counts = np.concatenate((self.keys, new.astype(np.uint64))), np.concatenate((self.counts, n))
            self.keys, inverse = np.unique(keys, return_inverse=True)
            self.counts = np.bincount(inverse, weights=counts, minlength=len(self.keys)).astype(np.int64)
            self.held, self.size = [], 0

    def rows(self, kind: int) -> pa.RecordBatch:
        self.merge()
        cols = [pa.array(np.full(len(self.keys), kind, np.int32)), pa.array(self.keys.view(np.int64)), pa.array(self.counts)]
        self.keys, self.counts = np.empty(0, np.uint64), np.empty(0, np.int64)
        return pa.RecordBatch.from_arrays(cols, names=["kind", "key", "n"])


COUNTS = "kind int, key long, n long"


def _count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    cache, words, grams = new_cache(), _Counter(), _Counter()
    end = np.array([END_WORD], np.uint64)
    for batch in batches:
        for at in range(0, batch.num_rows, 256):
            part = batch.slice(at, 256)
            for key, data in zip(part.column(0).to_pylist(), part.column(1).to_pylist()):
                if fold_of(key) != HELD_OUT:
                    data = (data or b"").lower()
                    words.add(np.concatenate((hash_words(data.split(), cache), end)))
                    grams.add(byte_grams(data))
            for kind, counter in ((_WORDS, words), (_GRAMS, grams)):
                if len(counter.keys) > 1_500_000:
                    yield counter.rows(kind)
    yield words.rows(_WORDS)
    yield grams.rows(_GRAMS)


def log_gamma(x: np.ndarray) -> np.ndarray:
    """Natural log of the gamma function for x > 0: shifted Stirling series."""
    shift = np.log(x) + np.log(x + 1) + np.log(x + 2) + np.log(x + 3) + np.log(x + 4) + np.log(x + 5)
    z = x + 6.0
    series = 1 / (12 * z) - 1 / (360 * z**3) + 1 / (1260 * z**5)
    return (z - 0.5) * np.log(z) - z + 0.5 * math.log(2 * math.pi) + series - shift


def _level(grams: np.ndarray, counts: np.ndarray, d: int, below):
    """The nodes of depth d, as a level of a tree, and what they pass to the level above.

    `below` holds what child nodes pass: keys, of which the last d + 1 bytes name the parent,
    and log block probabilities.
    """
    part = grams.astype(np.uint64) & np.uint64((1 << 8 * (d + 1)) - 1)
    context, byte = part >> np.uint64(8) << np.uint64(8), part & np.uint64(255)
    keys = np.concatenate([context | byte >> np.uint64(j + 1) | np.uint64(1 << (7 - j)) for j in range(8)])
    bits = np.concatenate([byte >> np.uint64(j) & np.uint64(1) for j in range(8)]).astype(bool)
    weight = np.tile(counts.astype(float), 8)
    nodes, at = np.unique(keys, return_inverse=True)
    ones = np.bincount(at, weights=weight * bits, minlength=len(nodes))
    total = np.bincount(at, weights=weight, minlength=len(nodes))
    own = log_gamma(ones + 0.5) + log_gamma(total - ones + 0.5) - log_gamma(total + 1) - math.log(math.pi)
    if below is None:
        whole, share = own, np.ones(len(nodes))
    else:
        child_keys, child_log = below
        up = np.searchsorted(nodes, child_keys & np.uint64((1 << 8 * (d + 1)) - 1))
        children = np.bincount(up, weights=child_log, minlength=len(nodes))
        whole = np.logaddexp(own, children) - _LN2
        share = np.exp(own - _LN2 - whole)
    return (nodes, (ones + 0.5) / (total + 1), share), (nodes, whole)


class ContextTree:
    """Nodes by depth: sorted keys (context << 8 | bits so far), estimate of a 1, own weight.

    `upper` gives the shallowest levels of a tree of which `grams` are one part.
    """

    def __init__(self, grams: np.ndarray, counts: np.ndarray, depth: int = DEPTH, upper=()):
        self.depth, self.levels, self.below = depth, [], None
        for d in range(depth, len(upper) - 1, -1):
            level, self.below = _level(grams, counts, d, self.below)
            self.levels.append(level)
        self.levels = [*upper, *reversed(self.levels)]

    def log_probability(self, grams: np.ndarray) -> np.ndarray:
        """Natural log of the probability of each string's last byte after the bytes before it."""
        grams = grams.astype(np.uint64)
        byte, out = grams & np.uint64(255), np.zeros(len(grams))
        for j in range(8):
            sofar = byte >> np.uint64(j + 1) | np.uint64(1 << (7 - j))
            p, found = np.full(len(grams), 0.5), np.zeros(len(grams), bool)
            for d in range(self.depth, -1, -1):
                nodes, estimate, share = self.levels[d]
                if not len(nodes):
                    continue
                key = (grams & np.uint64((1 << 8 * (d + 1)) - 1)) >> np.uint64(8) << np.uint64(8) | sofar
                at = np.minimum(np.searchsorted(nodes, key), len(nodes) - 1)
                here = nodes[at] == key
                w = np.where(found, share[at], 1.0)
                p = np.where(here, w * estimate[at] + (1 - w) * p, p)
                found |= here
            out += np.log(np.where(byte >> np.uint64(j) & np.uint64(1), p, 1 - p))
        return out


class GramTable:
    """Open-addressing table from strings to log probabilities, probed for whole arrays."""

    def __init__(self, grams: np.ndarray, values: np.ndarray):
        size = 1 << max(10, int(4 * len(grams) + 1).bit_length())
        self.mask = np.uint32(size - 1)
        self.keys, self.used, self.values = np.zeros(size, np.uint32), np.zeros(size, bool), np.zeros(size, np.float32)
        left, at = np.arange(len(grams)), self._home(grams)
        while len(left):
            free = ~self.used[at[left]]
            _, first = np.unique(at[left][free], return_index=True)
            put = left[free][first]
            self.keys[at[put]], self.values[at[put]], self.used[at[put]] = grams[put], values[put], True
            left = np.setdiff1d(left, put, assume_unique=True)
            at[left] = at[left] + np.uint32(1) & self.mask

    def _home(self, grams: np.ndarray) -> np.ndarray:
        h = grams * np.uint32(0x9E3779B1)
        return (h ^ h >> np.uint32(15)) & self.mask

    def look_up(self, grams: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(values, where not found)."""
        at = self._home(grams)
        out = self.values[at]
        wrong = np.nonzero((self.keys[at] != grams) | ~self.used[at])[0]
        missing = []
        while len(wrong):
            gone = ~self.used[at[wrong]]
            missing.append(wrong[gone])
            wrong = wrong[~gone]
            at[wrong] = at[wrong] + np.uint32(1) & self.mask
            hit = self.used[at[wrong]] & (self.keys[at[wrong]] == grams[wrong])
            out[wrong[hit]] = self.values[at[wrong[hit]]]
            wrong = wrong[~hit]
        return out, np.concatenate(missing) if missing else np.empty(0, np.int64)


SCORED = (
    "doc_id long, held_out boolean, n_tokens long, n_bytes long, head_known long, head_logs double, head_grams double, "
    "rest array<struct<h:long,n:int>>, odd array<struct<h:long,n:int>>"
)


def _tallies(keys: list, counts: list) -> pa.Array:
    """An Arrow column of lists of (h, n) from one array of each per row."""
    ends = np.concatenate(([0], np.cumsum([len(k) for k in keys])))
    struct = pa.StructArray.from_arrays(
        [pa.array(np.concatenate(keys).astype(np.uint64).view(np.int64)), pa.array(np.concatenate(counts).astype(np.int32))], names=["h", "n"]
    )
    kind = pa.list_(pa.struct([("h", pa.int64()), ("n", pa.int32())]))
    return pa.ListArray.from_arrays(pa.array(ends, pa.int32()), struct).cast(kind)


def _score(shared):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table, head, head_logs, end_log = shared.value
        cache = new_cache()
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part, rows, rest, odd = batch.slice(at, 256), [], [], []
                for key, data in zip(part.column(0).to_pylist(), part.column(1).to_pylist()):
                    data = (data or b"").lower()
                    h = hash_words(data.split(), cache)
                    pos = np.minimum(np.searchsorted(head, h), len(head) - 1) if len(head) else np.zeros(len(h), int)
                    known = head[pos] == h if len(head) else np.zeros(len(h), bool)
                    rest.append(np.unique(h[~known], return_counts=True))
                    grams = byte_grams(data)
                    logs, missing = table.look_up(grams)
                    odd.append(np.unique(grams[missing], return_counts=True))
                    there = float(logs.sum(dtype=np.float64) - logs[missing].sum(dtype=np.float64))
                    base = float(head_logs[pos[known]].sum()) + end_log
                    rows.append((key, fold_of(key) == HELD_OUT, len(h) + 1, len(data), int(known.sum()) + (end_log > 0), base, there))
                kinds = [pa.int64(), pa.bool_(), pa.int64(), pa.int64(), pa.int64(), pa.float64(), pa.float64()]
                cols = [pa.array(c, k) for c, k in zip(zip(*rows), kinds)] + [_tallies(*zip(*rest)), _tallies(*zip(*odd))]
                names = "doc_id held_out n_tokens n_bytes head_known head_logs head_grams rest odd".split()
                yield pa.RecordBatch.from_arrays(cols, names=names)

    return run


def _arrays(df: DataFrame, *names: str) -> list[np.ndarray]:
    got = df.toArrow()
    return [got.column(n).to_numpy() for n in names]


def _held(batches: Iterator[pa.RecordBatch]) -> tuple[np.ndarray, np.ndarray]:
    """Strings and counts of one partition of the model."""
    keys, n = [np.empty(0, np.int64)], [np.empty(0, np.int64)]
    for batch in batches:
        keys.append(batch.column(0).to_numpy())
        n.append(batch.column(1).to_numpy())
    return np.concatenate(keys).astype(np.uint32), np.concatenate(n)


def _passed_up(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Log block probabilities below each node of depth SHARED - 1, as far as this partition holds them."""
    tree = ContextTree(*_held(batches), upper=[None] * SHARED)
    keys, whole = tree.below
    up, at = np.unique(keys & np.uint64((1 << 8 * SHARED) - 1), return_inverse=True)
    logs = np.bincount(at, weights=whole, minlength=len(up))
    yield pa.RecordBatch.from_arrays([pa.array(up.view(np.int64)), pa.array(logs)], names=["key", "log"])


def _asked(shared):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, n = _held(batches)
        tree, asked = ContextTree(keys[n > 0], n[n > 0], upper=shared.value), keys[n == 0]
        for at in range(0, len(asked), 1 << 16):
            some = asked[at : at + (1 << 16)]
            yield pa.RecordBatch.from_arrays([pa.array(some.astype(np.int64)), pa.array(tree.log_probability(some))], names=["key", "log"])

    return run


class Model:
    """The tree over the table of strings (key, n): shared levels here, the others in partitions."""

    def __init__(self, strings: DataFrame):
        self.strings, self.size = strings.select("key", "n"), strings.count()
        passed = self._parts(self.strings, self.size).mapInArrow(_passed_up, "key long, log double")
        keys, logs = _arrays(passed.groupBy("key").agg(F.sum("log").alias("log")), "key", "log")
        ends = strings.groupBy(F.col("key").bitwiseAND((1 << 8 * SHARED) - 1).alias("key")).agg(F.sum("n").alias("n"))
        grams, n = _arrays(ends, "key", "n")
        self.upper, below = [], (keys.astype(np.uint64), logs)
        for d in range(SHARED - 1, -1, -1):
            level, below = _level(grams, n, d, below)
            self.upper.insert(0, level)
        self.shared = strings.sparkSession.sparkContext.broadcast(self.upper)

    def _parts(self, rows: DataFrame, size: int) -> DataFrame:
        parts = max(LEAST_PARTS, -(-size // PART_GRAMS))
        return rows.repartition(parts, F.shiftright("key", 8).bitwiseAND((1 << 8 * SHARED) - 1))

    def logs(self, asked: DataFrame, size: int) -> DataFrame:
        """(key, log): natural log of the probability of each of `size` asked strings (key)."""
        rows = self.strings.union(asked.select("key", F.lit(0).cast("long")))
        return self._parts(rows, self.size + size).mapInArrow(_asked(self.shared), "key long, log double")

    def head(self, most: int) -> GramTable:
        """The most frequent strings, at most so many."""
        some = self.strings if self.size <= most else self.strings.orderBy(F.desc("n"), "key").limit(most)
        keys, logs = _arrays(self.logs(some, min(self.size, most)), "key", "log")
        return GramTable(keys.astype(np.uint32), logs)


def score(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", head_words: int = HEAD_WORDS,
    head_grams: int = HEAD_GRAMS,
) -> DataFrame:
    """One row per document: unigram base and model score, both in log10, with their counts."""
    spark = docs.sparkSession
    kept = SharedTables(spark, "lm")
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").cast("binary").alias("text"))
    counts = kept.put("counts", rows.mapInArrow(_count, COUNTS).groupBy("kind", "key").agg(F.sum("n").alias("n")))
    words = counts.where(F.col("kind") == _WORDS).select(F.col("key").alias("h"), F.col("n").alias("c"))
    total, distinct = words.agg(F.coalesce(F.sum("c"), F.lit(0)), F.count("*")).first()
    at_end = (words.where(F.col("h") == END_WORD).first() or (0, 0))[1]
    head, head_counts = _arrays(words.where(F.col("h") != END_WORD).orderBy(F.desc("c"), "h").limit(head_words), "h", "c")
    order = np.argsort(head.view(np.uint64))
    head, head_counts = head.view(np.uint64)[order], head_counts[order]
    model = Model(counts.where(F.col("kind") == _GRAMS))
    shared = spark.sparkContext.broadcast((model.head(head_grams), head, np.log10(head_counts + 1.0), math.log10(at_end + 1.0)))
    scored = rows.mapInArrow(_score(shared), SCORED).withColumn("row", F.monotonically_increasing_id())
    scored = kept.put("scored", scored)
    tally = lambda name: scored.select("row", F.explode(name).alias("w")).select("row", F.col("w.h").alias("h"), F.col("w.n").alias("n"))
    met = tally("rest").join(words, "h")  # words that training never saw add log10(1) = 0
    asked = kept.put("asked", tally("odd").select(F.col("h").alias("key")).distinct())
    n_asked = asked.count()
    logs = broadcast_if_small(kept.put("odd-logs", model.logs(asked, n_asked)), n_asked)
    odd = tally("odd").join(logs.select(F.col("key").alias("h"), "log"), "h")
    none = F.lit(None)
    both = met.select("row", (F.col("n") * F.log10(F.col("c") + 1.0)).alias("logs"), "n", none.cast("double").alias("grams")).union(
        odd.select("row", none.cast("double"), none.cast("int"), F.col("n") * F.col("log"))
    )
    sums = both.groupBy("row").agg(F.sum("logs").alias("logs"), F.sum("n").alias("known"), F.sum("grams").alias("grams"))
    out = scored.drop("rest", "odd").join(sums, "row", "left")
    out = out.withColumn("score", (F.col("head_grams") + F.coalesce("grams", F.lit(0.0))) / F.lit(_LN10))
    each = math.log10(total + distinct + 1)
    return out.select(
        "doc_id", "held_out", "n_tokens",
        (F.col("head_known") + F.coalesce("known", F.lit(0))).alias("n_known"),
        F.lit(int(total)).cast("long").alias("train_tokens"),
        (F.col("head_logs") + F.coalesce("logs", F.lit(0.0)) - F.col("n_tokens") * F.lit(each)).alias("base_score"),
        "score",
        (-F.col("score") * F.lit(_LN10 / _LN2) / (F.col("n_bytes") + 1)).alias("bits_per_byte"),
    )

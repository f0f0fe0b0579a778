"""Exact Jaccard join on word shingles with a token-group matrix.

A document's set holds the 64-bit hashes of its distinct 5-word shingles.  Equal sets become
one class.  Two classes link when 100 * intersection >= 75 * union.

1. Groups.  Classes are sorted by their min-hashes, once from each of a few on.  In a run that
   agrees in the first, each is bounded against the run's first and against its neighbour and
   then compared exactly; the links found join similar classes into groups.  Thousands of near
   copies cost a few comparisons per member, not one per pair, and no task needs all of them.
2. Token-group matrix.  Rows (token, group) hold the union of each group's tokens.  Only the
   tokens that may decide are stored: in one global order, two sets that link share a token
   among the first (1 - 0.75) parts of each.  Very frequent tokens come last in that order.
   Beside them stands each group's whole union, as bits: a token sets the bit its hash names.
3. Bounds.  A class meets the groups whose unions share a deciding token.  What the first parts
   share bounds the intersection with any member; so does every bit of the class that the
   group's union lacks, as some token of the class is then in no member.  Most groups are out.
4. Opening.  Only groups that still qualify, between components that are not joined yet, are
   opened: first for the likeliest class of each two components, then for all that is left.
   A group opens by cells, each a matrix of some members' bits, which bound them one by one;
   those that remain are compared exactly.

Links found in 1 and 4 join classes to components.  No pair within a component is enumerated,
no candidate is capped, and every bound is exact, so no link between components is lost.

Defined results: words are lower-cased A-Z; a text of fewer than five words is one shingle;
without words or text the set is empty and the document is a component of its own; rows with
a null id are left out of components' smallest id but link what they link; an empty table
gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce
from itertools import count

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import SharedTables, broadcast_if_small, hash_words, lean, mix, new_cache, small_batches, window_hashes, without

SHINGLE, PERCENT = 5, 75
MIN_HASHES = 4
#: Bits per token of a set's bit row, at least; least number of bits.
BITS_PER_TOKEN, LEAST_BITS = 4, 512
#: Ranges of tokens that are exchanged one after the other; a range's shuffle files are let go
#: before the next range needs room.
RANGES = 4
#: Members of a cell, in which groups are opened, about.
CELL = 64
#: Frequent tokens that go last in the global order: at most so many, from a sample of classes.
HOT_TOKENS, HOT_SAMPLE, HOT_LEAST = 20_000, 16, 24
_SIGN = np.uint64(1 << 63)


def _signed(x: np.ndarray) -> np.ndarray:
    return (x ^ _SIGN).view(np.int64)


def shingle_set(data: bytes, cache, size: int = SHINGLE) -> np.ndarray:
    """Sorted distinct signed hashes of the shingles of a lower-cased text."""
    words = data.lower().split()
    if not words:
        return np.empty(0, np.int64)
    h = hash_words(words, cache)
    if len(words) < size:
        return _signed(window_hashes(h, len(words), seed=len(words)))
    return np.unique(_signed(window_hashes(h, size)))


def class_id(tokens: np.ndarray) -> int:
    """64-bit name of a set, from all its tokens."""
    name = xxhash.xxh3_64_intdigest(tokens.tobytes())
    return name - (1 << 64) if name >> 63 else name


def first_part(n: int, percent: int = PERCENT) -> int:
    """Tokens of a set of n of which a linked set must share one: n - ceil(n * t) + 1."""
    return n + (-n * percent) // 100 + 1


def bit_row(tokens: np.ndarray) -> np.ndarray:
    """The set as bits, 64 to a number: a token sets the bit that the low end of its hash names."""
    width = max(LEAST_BITS, 1 << (BITS_PER_TOKEN * len(tokens) - 1).bit_length())
    bits = np.zeros(width, bool)
    bits[tokens.view(np.uint64) & np.uint64(width - 1)] = True
    return np.packbits(bits, bitorder="little").view(np.uint64)


def folded(row: np.ndarray, width: int) -> np.ndarray:
    """A bit row at a lesser width, as `bit_row` would have given it there."""
    while len(row) > width:
        row = row[: len(row) // 2] | row[len(row) // 2 :]
    return row


def most_shared(n: int, a: np.ndarray, b: np.ndarray) -> int:
    """Tokens that a set of n with bits `a` can share with what has bits `b`, at most: every bit
    of `a` that `b` lacks stands for a token of its own."""
    width = min(len(a), len(b))
    return n - int(np.bitwise_count(folded(a, width) & ~folded(b, width)).sum())


DESCRIBED = "doc_id long, sid long, n long, last long, mins array<long>, firsts array<long>, bits binary"


def _lists(arrays: list) -> pa.Array:
    """An Arrow list column from arrays, null where one is None."""
    offsets = np.concatenate(([0], np.cumsum([0 if x is None else len(x) for x in arrays]))).astype(np.int32)
    there = [x for x in arrays if x is not None]
    flat = np.concatenate(there) if there else np.empty(0, np.int64)
    mask = pa.array([x is None for x in arrays], pa.bool_())
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(flat, pa.int64()), mask=mask)


def _first_tokens(tokens: np.ndarray, hot: np.ndarray) -> tuple[np.ndarray, int]:
    """The tokens that decide, in the global order (by hash, frequent ones last), and the place
    of their last one in that order."""
    k, late = first_part(len(tokens)), None
    if len(hot):
        late = hot[np.minimum(np.searchsorted(hot, tokens), len(hot) - 1)] == tokens
        tokens = np.concatenate((tokens[~late], tokens[late]))
    behind = late is not None and k > len(late) - int(late.sum())
    return tokens[:k], (int(tokens[k - 1]) >> 2) + (1 << 61) + (behind << 62)


def _describe(hot: np.ndarray):
    """Class, size and min-hashes of every document; a task's first copy of a class also
    carries the tokens that decide."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache, seen = new_cache(), set()
        salts = [np.uint64(0x9E3779B97F4A7C15 * (2 * i + 1) & (1 << 64) - 1) for i in range(MIN_HASHES)]
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                sids, sizes, mins, firsts, lasts, bits = [], [], [], [], [], []
                for data in part.column(1).to_pylist():
                    tokens = shingle_set(data or b"", cache)
                    sid = class_id(tokens) if len(tokens) else None
                    new = sid is not None and sid not in seen
                    if new and len(seen) < 1_000_000:  # beyond, copies are told apart after the exchange
                        seen.add(sid)
                    u = tokens.view(np.uint64)
                    sids.append(sid)
                    sizes.append(len(tokens))
                    mins.append(np.array([mix(u ^ s).min() for s in salts]).view(np.int64) if new else None)
                    first, last = _first_tokens(tokens, hot) if new else (None, None)
                    firsts.append(first)
                    lasts.append(last)
                    bits.append(bit_row(tokens).tobytes() if new else None)
                cols = [part.column(0), *(pa.array(x, pa.int64()) for x in (sids, sizes, lasts)), _lists(mins), _lists(firsts), pa.array(bits, pa.binary())]
                yield pa.RecordBatch.from_arrays(cols, names=["doc_id", "sid", "n", "last", "mins", "firsts", "bits"])

    return run


def _whole_sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    cache = new_cache()
    for batch in batches:
        for at in range(0, batch.num_rows, 256):
            sets = [shingle_set(data or b"", cache) for data in batch.slice(at, 256).column(0).to_pylist()]
            sets = [x for x in sets if len(x)]
            cols = [pa.array(map(class_id, sets), pa.int64()), pa.array(map(len, sets), pa.int64()), _lists(sets)]
            yield pa.RecordBatch.from_arrays(cols, names=["sid", "n", "tokens"])


BOUNDED = "a long, b long, many boolean, score double"


def _bounded(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (a, b, many, n, m, abits, bbits) whose bits leave room for a link, with the likeness
    they allow.  With `many`, b is a group, bbits its union and m its least member in question."""
    for batch in batches:
        cols = [c.to_pylist() for c in batch.columns[:5]]
        keep, score = [], []
        for i, (_, _, many, n, m) in enumerate(zip(*cols)):
            a, b = (np.frombuffer(batch.column(k)[i].as_buffer(), np.uint64) for k in (5, 6))
            shared = most_shared(n, a, b)
            if not many:
                shared = min(shared, most_shared(m, b, a))
            if (100 + PERCENT) * shared >= PERCENT * (n + m):
                keep.append(i)
                score.append(shared / (n + m - shared))
        at = pa.array(keep, pa.int64())
        yield pa.RecordBatch.from_arrays([*(batch.column(k).take(at) for k in range(3)), pa.array(score, pa.float64())], names=["a", "b", "many", "score"])


NEXT = "a long, b long"


def _neighbours(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Pairs of each row (way, mark, sid, n) with the first and the one before of its way and
    mark in this task, where their sizes are near."""
    first = before = (None, None, 0, 0)
    for batch in batches:
        a, b = [], []
        for row in zip(*(c.to_pylist() for c in batch.columns[:4])):
            if first[:2] != row[:2]:
                first = before = row
                continue
            for old in {first, before}:
                if 100 * min(old[3], row[3]) >= PERCENT * max(old[3], row[3]):
                    a.append(min(old[2], row[2]))
                    b.append(max(old[2], row[2]))
            before = row
        yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])


CELLS = "g long, cell long, m long, ids array<long>, ns array<long>, bits binary"


def _cells(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (g, cell, sid, n, bits) sorted by g and cell to one row a cell: its members and, at the
    least width among them, their bits one after the other."""

    def row(held):
        rows = [np.frombuffer(x[4], np.uint64) for x in held]
        width = min(map(len, rows))
        ids, ns = [x[2] for x in held], [x[3] for x in held]
        return (*held[0][:2], min(ns), ids, ns, np.concatenate([folded(r, width) for r in rows]).tobytes())

    def batch_of(rows):
        kinds = [pa.int64()] * 3 + [pa.list_(pa.int64())] * 2 + [pa.binary()]
        names = ["g", "cell", "m", "ids", "ns", "bits"]
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows) if rows else [[]] * 6, kinds)], names=names)

    held: list[tuple] = []
    for batch in batches:
        out = []
        for one in zip(*(c.to_pylist() for c in batch.columns)):
            if held and held[0][:2] != one[:2]:
                out.append(row(held))
                held = []
            held.append(one)
        yield batch_of(out)
    yield batch_of([row(held)] if held else [])


def _opening(best: bool):
    """Rows (a, n, abits, ids, ns, bits) to the members whose bits allow a link with a, or with
    `best` the likeliest of each row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out_a, out_b, out_score = [], [], []
            for i, (a, n) in enumerate(zip(batch.column(0).to_pylist(), batch.column(1).to_pylist())):
                ids, ns = (batch.column(k)[i].values.to_numpy() for k in (3, 4))
                members = np.frombuffer(batch.column(5)[i].as_buffer(), np.uint64).reshape(len(ids), -1)
                mine = np.frombuffer(batch.column(2)[i].as_buffer(), np.uint64)
                if len(mine) < members.shape[1]:
                    members = np.stack([folded(x, len(mine)) for x in members])
                mine = folded(mine, members.shape[1])
                shared = np.minimum(n - np.bitwise_count(mine & ~members).sum(1, dtype=np.int64), ns - np.bitwise_count(members & ~mine).sum(1, dtype=np.int64))
                at = np.nonzero(((100 + PERCENT) * shared >= PERCENT * (n + ns)) & (ids != a))[0]
                score = shared[at] / (n + ns[at] - shared[at])
                if best and len(at):
                    top = int(np.argmax(score))
                    at, score = at[top : top + 1], score[top : top + 1]
                out_a.append(np.full(len(at), a))
                out_b.append(ids[at])
                out_score.append(score)
            cols = [pa.array(np.concatenate(x) if x else [], k) for x, k in ((out_a, pa.int64()), (out_b, pa.int64()), (out_score, pa.float64()))]
            yield pa.RecordBatch.from_arrays(cols, names=["a", "b", "score"])

    return run


UNIONS = "key long, bits binary"


def _unions(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Bit rows (key, bits) joined by key, as far as a task has them."""
    held: dict[int, np.ndarray] = {}

    def rows():
        return pa.RecordBatch.from_arrays([pa.array(held, pa.int64()), pa.array([x.tobytes() for x in held.values()], pa.binary())], names=["key", "bits"])

    size = 0
    for batch in batches:
        for i, key in enumerate(batch.column(0).to_pylist()):
            row = np.frombuffer(batch.column(1)[i].as_buffer(), np.uint64)
            old = held.get(key)
            if old is not None:
                width = min(len(old), len(row))
                row = folded(old, width) | folded(row, width)
            held[key] = row.copy() if old is None else row
            size += 0 if old is not None else row.nbytes
        if size > 64 << 20:  # the rest is joined after the exchange
            yield rows()
            held.clear()
            size = 0
    yield rows()


def _needed(n, m):
    """Least intersection of linked sets of n and m tokens."""
    return F.ceil(PERCENT * (n + m) / F.lit(100 + PERCENT))


def _undecided(n):
    """Tokens of a set of n beyond its first part."""
    return F.ceil(n * PERCENT / F.lit(100)) - 1


def _may_link(n: str, last: str, m: str, mlast: str, shared: str):
    """Whether two sets whose first parts share `shared` tokens can link.

    Up to the earlier of the two ends every shared token has been seen, so the set whose first
    part ends there can gain only by its tokens beyond.
    """
    n, last, m, mlast, shared = map(F.col, (n, last, m, mlast, shared))
    return F.when(mlast >= last, _undecided(n)).otherwise(_undecided(m)) + shared >= _needed(n, m)


def _group_may_hold():
    """Whether a group's union leaves room for some member that links, by the same bound with
    the least and largest member sizes that come into question.

    What a member's own tokens allow may be one more at a smaller size than at the largest."""
    n, c = F.col("n"), F.col("c")
    lo = F.greatest("lo", F.ceil(n * PERCENT / F.lit(100)))
    hi = F.least("hi", F.floor(n * 100 / F.lit(PERCENT)))
    own = _undecided(n) + c >= _needed(n, lo)
    theirs = (F.col("glast") < F.col("last")) & (_undecided(hi) + c + 1 >= _needed(n, hi))
    return (lo <= hi) & (own | theirs)


def _near(n: str, m: str):
    """Whether sizes n and m allow a link at all."""
    return 100 * F.least(n, m) >= PERCENT * F.greatest(n, m)


SETS = "sid long, n long, tokens array<long>"


class Join:
    """One run of the join over `docs`; `result` is its outcome per document."""

    def __init__(self, docs: DataFrame, id_col: str = "doc_id", text_col: str = "text"):
        self.spark = docs.sparkSession
        small_batches(self.spark)
        self.kept = SharedTables(self.spark, "jaccard")
        self.docs = docs.select(
            F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").cast("binary").alias("text")
        )

    # -- bounds by bits and exact comparison -----------------------------------------------

    def _bits_of(self, sids: DataFrame, name: str) -> DataFrame:
        """(sid, n, bits) of the classes in `sids`."""
        wanted = self.kept.put(f"{name}-sids", sids.distinct())
        rows = self.described.where("bits is not null").select("sid", "n", "bits")
        rows = rows.join(broadcast_if_small(wanted, wanted.count()), "sid", "left_semi")
        return self.kept.put(f"{name}-bits", rows.dropDuplicates(["sid"]))

    def _allowed(self, pairs: DataFrame, name: str, bits: DataFrame | None = None) -> DataFrame:
        """Those of the pairs of classes (a, b) whose bits allow a link, with their score."""
        pairs = self.kept.put(f"{name}-asked", pairs.select("a", "b").distinct())
        if bits is None:
            bits = self._bits_of(pairs.select(F.col("a").alias("sid")).union(pairs.select("b")), name)
        mine = bits.select(F.col("sid").alias("a"), "n", F.col("bits").alias("abits"))
        its = bits.select(F.col("sid").alias("b"), F.col("n").alias("m"), F.col("bits").alias("bbits"))
        both = pairs.join(mine, "a").join(its, "b").where(_near("n", "m"))
        both = both.select("a", "b", F.lit(False).alias("many"), "n", "m", "abits", "bbits")
        return self.kept.put(f"{name}-allowed", both.mapInArrow(lean(_bounded), BOUNDED).drop("many"))

    def _sets_of(self, sids: DataFrame, name: str) -> DataFrame:
        """Whole sets of the classes in `sids`, from one document each; a class that only rows
        without an id hold is found among those."""
        wanted = self.classes.join(sids.distinct(), "sid", "left_semi").select(F.col("rep").alias("doc_id"), "sid")
        wanted = self.kept.put(f"{name}-docs", wanted)
        rows = wanted.count()
        ids = broadcast_if_small(wanted.select("doc_id").where("doc_id is not null"), rows)
        texts = self.docs.join(ids, "doc_id", "left_semi").select("text")
        if not wanted.where("doc_id is null").isEmpty():
            texts = texts.union(self.docs.where("doc_id is null").select("text"))
        sets = texts.mapInArrow(lean(_whole_sets), SETS).join(broadcast_if_small(wanted.select("sid"), rows), "sid", "left_semi")
        return self.kept.put(f"{name}-sets", sets)

    def _linked(self, pairs: DataFrame, name: str, sets: DataFrame | None = None) -> DataFrame:
        """Those of the pairs (a, b) whose sets link, by the exact sizes of whole sets."""
        pairs = self.kept.put(f"{name}-pairs", pairs.select("a", "b").distinct())
        if sets is None:
            sets = self._sets_of(pairs.select(F.col("a").alias("sid")).union(pairs.select("b")), name)
        a = sets.select(F.col("sid").alias("a"), F.col("tokens").alias("ta"))
        b = sets.select(F.col("sid").alias("b"), F.col("tokens").alias("tb"))
        same = F.size(F.array_intersect("ta", "tb"))
        either = F.size("ta") + F.size("tb") - same
        both = pairs.join(a, "a").join(b, "b").where(100 * same >= PERCENT * either)
        return self.kept.put(f"{name}-links", both.select("a", "b"))

    def _components(self, links: DataFrame, name: str) -> DataFrame:
        """(sid, comp): the least class reachable from each class that has a link.

        Every class offers the least label among its neighbours to itself and to the class its
        own label names, and then points at what that one points at, so trees hang onto each
        other whole and rounds stay few.  Labels only fall; a round that changes none ends it.
        Labels are written each round.
        """
        both = links.select(F.col("a").alias("u"), F.col("b").alias("v"))
        both = self.kept.put(f"{name}-arcs", both.union(both.select("v", "u")).where("u <> v").distinct())
        label = self.kept.put(f"{name}-0", both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("comp")))
        for step in count(1):
            near = both.join(label.select(F.col("u").alias("v"), F.col("comp").alias("c")), "v").groupBy("u").agg(F.min("c").alias("c"))
            own = F.struct("u", F.least("comp", "c").alias("comp"), F.col("comp").alias("was"))
            root = F.struct(F.col("comp").alias("u"), F.col("c").alias("comp"), F.lit(None).cast("long").alias("was"))
            offers = label.join(near, "u").select(F.explode(F.array(own, root)).alias("o")).select("o.*")
            hung = self.kept.put(f"{name}-hung-{step}", offers.groupBy("u").agg(F.min("comp").alias("comp"), F.max("was").alias("was")))
            jump = hung.select(F.col("u").alias("comp"), F.col("comp").alias("over"))
            new = hung.join(jump, "comp").select("u", F.least("comp", "over").alias("comp"), "was")
            new = self.kept.put(f"{name}-{step}", new)
            self.kept.drop(f"{name}-{step - 1}")
            self.kept.drop(f"{name}-hung-{step}")
            if new.where("comp <> was").isEmpty():
                break
            label = new.drop("was")
        return new.select(F.col("u").alias("sid"), "comp")

    # -- steps -----------------------------------------------------------------------------

    def _read(self) -> None:
        self.described = self.kept.put("described", self.docs.mapInArrow(lean(_describe(self._hot_tokens())), DESCRIBED))
        grouped = self.described.where("n > 0").groupBy("sid")
        self.classes = self.kept.put(
            "classes",
            grouped.agg(F.min("doc_id").alias("rep"), F.first("n").alias("n"), F.max("last").alias("last"), F.first("mins", True).alias("mins")),
        )

    def _near_links(self) -> DataFrame:
        marks = [F.col("mins")[i] for i in range(MIN_HASHES)]
        turned = [F.struct(F.lit(i).alias("way"), *[m.alias(f"m{j}") for j, m in enumerate(marks[i:] + marks[:i])]) for i in range(MIN_HASHES)]
        rows = self.classes.select("sid", "n", F.explode(F.array(*turned)).alias("o")).select("o.way", "o.m0", "sid", "n", *[f"o.m{j}" for j in range(1, MIN_HASHES)])
        keys = ["way", *[f"m{j}" for j in range(MIN_HASHES)], "sid"]
        parts = int(self.spark.conf.get("spark.sql.shuffle.partitions"))
        pairs = rows.repartitionByRange(parts, *keys).sortWithinPartitions(*keys).mapInArrow(lean(_neighbours), NEXT)
        links = self._linked(self._allowed(pairs, "near"), "near")
        for name in ("near-sets", "near-bits"):
            self.kept.drop(name)
        return links

    def _hot_tokens(self) -> np.ndarray:
        """Tokens that many sampled classes hold; they only change the order, not the result."""
        some = self.docs.where(F.pmod(F.xxhash64("doc_id"), F.lit(HOT_SAMPLE)) == 0).select("text")
        seen = some.mapInArrow(lean(_whole_sets), SETS).select(F.explode("tokens").alias("t"))
        top = seen.groupBy("t").count().where(F.col("count") >= HOT_LEAST).orderBy(F.desc("count"), "t").limit(HOT_TOKENS)
        return np.sort(np.array([r[0] for r in top.collect()], np.int64))

    def _met(self, grouped: DataFrame) -> DataFrame:
        """Classes (a) and groups of others (b), or other classes of no group, that share deciding
        tokens and pass the bounds of the first parts and of the bits."""
        grouped = broadcast_if_small(grouped, grouped.count())
        firsts = self.described.where("firsts is not null").select("sid", F.col("n").cast("int").alias("n"), "firsts").join(grouped, "sid", "left")
        home, many = F.coalesce("g", "sid").alias("home"), F.col("g").isNotNull().alias("mine")
        rows = firsts.select(F.explode("firsts").alias("token"), "sid", home, many, "n")
        parts = [self.kept.put(f"met-{i}", self._met_in(rows.where(F.pmod("token", F.lit(RANGES)) == i))) for i in range(RANGES)]
        met = reduce(DataFrame.union, parts).groupBy("sid", "gid", "many").agg(
            F.first("n").alias("n"), F.sum("c").alias("c"), F.min("lo").alias("lo"), F.max("hi").alias("hi")
        )
        # What sizes alone leave undecided, before the ends of the first parts are looked up.
        least = F.greatest("lo", F.ceil(F.col("n") * PERCENT / F.lit(100))).cast("long").alias("m")
        most = F.least("hi", F.floor(F.col("n") * 100 / F.lit(PERCENT)))
        open_ = F.greatest(_undecided(F.col("n")), _undecided(most)) + F.col("c") + F.when(F.col("many"), 1).otherwise(0)
        met = self.kept.put("met-sizes", met.where((least <= most) & (open_ >= _needed(F.col("n"), least))))
        for i in range(RANGES):
            self.kept.drop(f"met-{i}")
        ends = self.classes.select("sid", "last")
        of_group = ends.join(grouped, "sid").groupBy(F.col("g").alias("gid")).agg(F.min("last").alias("glast")).withColumn("many", F.lit(True))
        targets = of_group.select("gid", "many", "glast").union(ends.select("sid", F.lit(False), "last"))
        met = met.join(ends, "sid").join(targets, ["gid", "many"])
        passes = F.when(F.col("many"), _group_may_hold()).otherwise(_may_link("n", "last", "lo", "glast", "c"))
        met = self.kept.put("met", met.where(passes).select("sid", "gid", "many", F.col("n").cast("long").alias("n"), least))

        wanted = met.select("sid").union(met.where("not many").select("gid"))
        members = grouped.join(met.where("many").select(F.col("gid").alias("g")).distinct(), "g", "left_semi")
        self.bits = self._bits_of(wanted.union(members.select("sid")), "met")
        self._split(members)
        both = met.join(self.bits.select("sid", F.col("bits").alias("abits")), "sid")
        groups = members.join(self.bits, "sid").select(F.col("g").alias("key"), "bits").mapInArrow(lean(_unions), UNIONS)
        targets = self._merged(groups).select(F.col("key").alias("gid"), F.lit(True).alias("many"), F.col("bits").alias("bbits"))
        both = both.join(targets.union(self.bits.select("sid", F.lit(False), "bits")), ["gid", "many"])
        both = both.select(F.col("sid").alias("a"), F.col("gid").alias("b"), "many", "n", "m", "abits", "bbits")
        return self.kept.put("met-allowed", both.mapInArrow(lean(_bounded), BOUNDED))

    def _met_in(self, rows: DataFrame) -> DataFrame:
        """(sid, gid, many) that share tokens of `rows` (token, sid, home, mine, n), with their number
        and the sizes in the groups among the holders of these."""
        posts = rows.repartition("token").dropDuplicates(["token", "sid"])
        unions = posts.groupBy("token", F.col("home").alias("gid"), F.col("mine").alias("many")).agg(F.min("n").alias("lo"), F.max("n").alias("hi"))
        first = F.when(F.col("many"), ~F.col("mine") | (F.col("home") < F.col("gid")))
        met = posts.join(unions, "token").where(
            (F.col("home") != F.col("gid")) & first.otherwise(~F.col("mine") & (F.col("sid") < F.col("gid")) & _near("n", "lo"))
        )
        return met.groupBy("sid", "gid", "many").agg(F.first("n").alias("n"), F.count("*").alias("c"), F.min("lo").alias("lo"), F.max("hi").alias("hi"))

    def _merged(self, unions: DataFrame) -> DataFrame:
        return unions.repartition("key").mapInArrow(lean(_unions), UNIONS)

    def _split(self, members: DataFrame) -> None:
        """The groups' cells, dealt by hash."""
        parts = members.groupBy("g").agg(F.ceil(F.count("*") / F.lit(CELL)).alias("parts"))
        held = members.join(parts, "g").select("g", F.pmod(F.xxhash64("sid"), "parts").alias("cell"), "sid").join(self.bits, "sid")
        held = held.select("g", "cell", "sid", "n", "bits").repartition("g", "cell").sortWithinPartitions("g", "cell")
        self.cells = self.kept.put("cells", held.mapInArrow(lean(_cells), CELLS))

    def _opened(self, asked: DataFrame, name: str, best: bool) -> DataFrame:
        """Pairs of a class (a) and the members (b) of a group that it asks for whose bits allow a
        link; with `best` the likeliest of each cell."""
        mine = self.bits.select(F.col("sid").alias("a"), "n", F.col("bits").alias("abits"))
        last = self.cells.groupBy("g").agg(F.max("cell").alias("last"))
        rows = asked.select("a", F.col("b").alias("g")).join(last, "g").join(mine, "a")
        rows = rows.select("a", "n", "abits", "g", F.explode(F.sequence(F.lit(0).cast("long"), "last")).alias("cell"))
        rows = rows.join(self.cells, ["g", "cell"]).select("a", "n", "abits", "ids", "ns", "bits")
        return self.kept.put(f"{name}-opened", rows.mapInArrow(lean(_opening(best)), "a long, b long, score double"))

    def _joined(self, grouped: DataFrame, near: DataFrame) -> DataFrame:
        """(sid, comp) of every class with a link, by the links that the token-group matrix adds.

        First every class is compared with its likeliest partner, then each two components open
        the likeliest group for one class; what lies within one component by then needs no
        comparison.  All that is left is opened and compared.
        """
        met = self._met(grouped)
        ends = met.where("not many").select("a", "b", "score", F.explode(F.array("a", "b")).alias("u"))
        best = ends.groupBy("u").agg(F.max(F.struct("score", "a", "b")).alias("top")).select("top.a", "top.b")
        links = near.union(self._linked(best, "likely"))

        def left_by(name: str) -> DataFrame:
            """What was met between two components (ca, cb) that the links found do not join."""
            self.comps = self._components(links, name)
            comps = broadcast_if_small(self.comps, self.comps.count())
            end = lambda x: comps.select(F.col("sid").alias(x), F.col("comp").alias(f"c{x}"))
            rows = met.join(end("a"), "a", "left").join(end("b"), "b", "left").withColumn("ca", F.coalesce("ca", "a")).withColumn("cb", F.coalesce("cb", "b"))
            return self.kept.put(f"{name}-left", rows.where("ca <> cb"))

        def opened(rows: DataFrame, name: str, best: bool) -> DataFrame:
            single = rows.where("not many").select("a", "b", "score")
            return single.union(self._opened(rows.where("many"), name, best))

        left = left_by("after-likely")
        two = [F.least("ca", "cb").alias("c1"), F.greatest("ca", "cb").alias("c2")]
        top = left.groupBy(*two).agg(F.max(F.struct("score", "a", "b", "many")).alias("top")).select("top.*")
        top = self.kept.put("top", top)
        pairs = opened(top, "top", True).groupBy("a").agg(F.max(F.struct("score", "b")).alias("top")).select("a", F.col("top.b").alias("b"))
        links = links.union(self._linked(pairs, "top"))
        left = left_by("after-top")
        last = self._linked(opened(left, "matrix", False), "matrix")
        links = links.union(last)
        return self.comps if last.isEmpty() else self._components(links, "final")

    def result(self) -> DataFrame:
        """One row per document: its set's size, its class and its component's smallest id."""
        self._read()
        near = self._near_links()
        grouped = self.kept.put("grouped", self._components(near, "groups").withColumnRenamed("comp", "g"))
        comps = self._joined(grouped, near)
        labelled = self.classes.select("sid", "rep").join(comps, "sid", "left").withColumn("comp", F.coalesce("comp", "sid"))
        least = labelled.groupBy("comp").agg(F.min("rep").alias("component_id"))
        of_class = self.kept.put("of-class", labelled.join(least, "comp").select("sid", "component_id"))
        return self.described.select("doc_id", "sid", "n").join(of_class, "sid", "left").select(
            "doc_id", F.col("n").alias("n_shingles"), F.coalesce("component_id", "doc_id").alias("component_id"), F.col("sid").alias("class_id")
        )


def components(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    return Join(docs, id_col, text_col).result()


def keep_one(docs: DataFrame) -> DataFrame:
    """The rows of `docs` with the smallest id of each component, all columns untouched.

    Rows without an id stay; of rows equal in id and text one stays."""
    found = components(docs).where(F.col("doc_id").isNotNull())
    heads = found.groupBy(F.col("doc_id").alias("_id")).agg(F.count_if(F.col("doc_id") == F.col("component_id")).alias("_rows"))
    odd = SharedTables(docs.sparkSession, "jaccard-heads").put("odd", heads.where("_rows <> 1"))
    mine = F.col("doc_id").cast("long")
    once = without(docs, mine, odd.select("_id"), odd.count())
    if odd.where("_rows > 1").isEmpty():
        return once
    again = docs.join(odd.where("_rows > 1"), mine == F.col("_id"), "left_semi")
    return once.union(again.dropDuplicates(["doc_id", "text"]))

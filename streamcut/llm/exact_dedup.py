"""Exact deduplication by Grace hashing.

Equal means identical after lower-casing A-Z.  Each scan task first merges the copies it
sees itself in a bounded table, so a text that fills a third of the rows crosses the
exchange once per flush and not once per row.  The exchange deals what is left by content
hash; it is the first level of partitioning, and its shuffle files are the spill.  A task
reads its bucket into an open-addressing table that compares complete texts; a bucket that
outgrows its memory is partitioned again by the next hash bits into files of the task's own
temporary folder, which are read back one by one and removed, down to buckets that fit.

Rows then find their group by the digest of their text in a join that Spark can split where
a group is hot.  Where only the rows that stay are wanted, they travel whole in the text's place,
so no text crosses an exchange twice.

Defined results: null texts count as empty and equal each other; among equal texts the row
with the largest doc_id stays; rows with a null id never beat others; repeated rows (same id
and text) share the verdict; an empty table gives no rows; other columns are ignored by
`dedup` and kept by `keep_one`.
"""

from __future__ import annotations

import hashlib
import os
import pickle
import shutil
import tempfile
from collections.abc import Iterator
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema

from .common import LOWER, UPPER, lean, null_safe_text, small_batches

#: Bytes of distinct text that a table may hold before it flushes or is partitioned again.
TABLE_BYTES = 48 << 20
FAN_OUT = 16
PARTIAL = "h long, text binary, top long, rows long"
WHOLE = "h long, top long, times long, row binary"
GROUPS = "digest binary, keep_id long, group_size long"


class ContentTable:
    """Open addressing over 64-bit hashes, linear probing, complete contents compared."""

    def __init__(self):
        self.slots = np.full(1 << 10, -1, np.int64)
        self.hashes: list[int] = []
        self.texts: list[bytes] = []
        self.top: list[int | None] = []
        self.rows: list[int] = []
        self.bytes = 0

    def add(self, h: int, text: bytes, top: int | None, rows: int) -> int:
        mask = len(self.slots) - 1
        at = h & mask
        while (i := self.slots[at]) >= 0:
            if self.hashes[i] == h and self.texts[i] == text:
                self.rows[i] += rows
                if top is not None and (self.top[i] is None or top > self.top[i]):
                    self.top[i] = top
                return int(i)
            at = (at + 1) & mask
        self.slots[at] = len(self.texts)
        self.hashes.append(h)
        self.texts.append(text)
        self.top.append(top)
        self.rows.append(rows)
        self.bytes += len(text) + 120
        if 3 * len(self.texts) > 2 * len(self.slots):
            self._grow()
        return len(self.texts) - 1

    def entries(self) -> Iterator[tuple]:
        """What `add` takes to build the table again."""
        return zip(self.hashes, self.texts, self.top, self.rows)

    def _grow(self) -> None:
        self.slots = np.full(4 * len(self.slots), -1, np.int64)
        mask = len(self.slots) - 1
        for i, h in enumerate(self.hashes):
            at = h & mask
            while self.slots[at] >= 0:
                at = (at + 1) & mask
            self.slots[at] = i

    def partial_rows(self) -> pa.RecordBatch:
        cols = [
            pa.array(self.hashes, pa.int64()),
            pa.array(self.texts, pa.binary()),
            pa.array(self.top, pa.int64()),
            pa.array(self.rows, pa.int64()),
        ]
        return pa.RecordBatch.from_arrays(cols, names=["h", "text", "top", "rows"])

    def group_rows(self) -> pa.RecordBatch:
        digests = [hashlib.sha256(t).digest() for t in self.texts]
        cols = [pa.array(digests, pa.binary()), pa.array(self.top, pa.int64()), pa.array(self.rows, pa.int64())]
        return pa.RecordBatch.from_arrays(cols, names=["digest", "keep_id", "group_size"])


class RowTable(ContentTable):
    """The same, with the whole rows (pickled, with how often) that have a text's largest id."""

    def __init__(self, text_at: int):
        super().__init__()
        self.text_at = text_at
        self.kept: list[dict[bytes, int]] = []

    def add(self, h: int, top: int | None, times: int, row: bytes) -> None:
        text = pickle.loads(row)[self.text_at]
        i = super().add(h, (text or b"").lower(), None, times)  # of bytes, `lower` changes A-Z only
        if i == len(self.kept):
            self.kept.append({})
            self.top[i] = top
        elif top is not None and (self.top[i] is None or top > self.top[i]):
            self.bytes -= sum(len(x) + 200 for x in self.kept[i])
            self.kept[i] = {}
            self.top[i] = top
        elif top != self.top[i]:
            return
        self.bytes += len(row) + 200 if row not in self.kept[i] else 0
        self.kept[i][row] = self.kept[i].get(row, 0) + times

    def entries(self) -> Iterator[tuple]:
        for h, top, rows in zip(self.hashes, self.top, self.kept):
            for row, times in rows.items():
                yield h, top, times, row

    def partial_rows(self) -> pa.RecordBatch:
        cols = list(zip(*self.entries()))
        kinds = [pa.int64(), pa.int64(), pa.int64(), pa.binary()]
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], names=["h", "top", "times", "row"])


def _merge_locally(limit: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = ContentTable()
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                for h, text, key in zip(*(part.column(i).to_pylist() for i in range(3))):
                    table.add(h, text, key, 1)
                if table.bytes > limit:
                    yield table.partial_rows()
                    table = ContentTable()
        if table.texts:
            yield table.partial_rows()

    return run


def _merge_rows(text_at: int, limit: int):
    """Rows (h, id, all columns of a document) to those that may stay, as `WHOLE`."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = RowTable(text_at)
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                for h, key, *row in zip(*(c.to_pylist() for c in batch.slice(at, 512).columns)):
                    table.add(h, key, 1, pickle.dumps(tuple(row), 5))
                if table.bytes > limit:
                    yield table.partial_rows()
                    table = RowTable(text_at)
        if table.texts:
            yield table.partial_rows()

    return run


def _spilled(rows: Iterator[tuple], level: int, limit: int, folder: str, made=ContentTable) -> Iterator[ContentTable]:
    """Tables over `rows` whose texts never meet in two tables; buckets of bounded size."""
    table, files = made(), None
    shift = 16 + 4 * level  # the exchange and the slots use other bits
    try:
        for row in rows:
            if files is None:
                table.add(*row)
                if table.bytes <= limit or len(table.texts) == 1 or shift > 56:
                    continue
                paths = [os.path.join(folder, f"{level}-{i}-{os.urandom(4).hex()}") for i in range(FAN_OUT)]
                files = [open(p, "wb") for p in paths]  # noqa: SIM115  closed below
                for kept in table.entries():
                    pickle.dump(kept, files[kept[0] >> shift & FAN_OUT - 1])
                table = made()
            else:
                pickle.dump(row, files[row[0] >> shift & FAN_OUT - 1])
    finally:
        for f in files or ():
            f.close()
    if files is None:
        yield table
        return
    del table
    for path in paths:
        yield from _spilled(_read_back(path), level + 1, limit, folder, made)
        os.remove(path)


def _read_back(path: str) -> Iterator[tuple]:
    with open(path, "rb") as f:
        while True:
            try:
                yield pickle.load(f)
            except EOFError:
                return


def _group_rows(table: ContentTable) -> Iterator[pa.RecordBatch]:
    yield table.group_rows()


def _rows_of(schema: pa.Schema):
    """The rows that a table has kept, in batches of bounded size."""

    def run(table: RowTable) -> Iterator[pa.RecordBatch]:
        def batch():
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*held), schema.types)], schema=schema)

        held, size = [], 0
        for _, _, times, row in table.entries():
            for _ in range(times):
                held.append(pickle.loads(row))
                size += len(row)
                if size > 4 << 20:
                    yield batch()
                    held, size = [], 0
        if held:
            yield batch()

    return run


def _grace(limit: int, made=ContentTable, out=_group_rows):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        folder = tempfile.mkdtemp(prefix="grace-")

        def rows():
            for batch in batches:
                for at in range(0, batch.num_rows, 512):
                    part = batch.slice(at, 512)
                    yield from zip(*(part.column(i).to_pylist() for i in range(4)))

        try:
            for table in _spilled(rows(), 0, limit, folder, made):
                if table.texts:
                    yield from out(table)
        finally:
            shutil.rmtree(folder, ignore_errors=True)

    return run


def _normalised(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    text = F.translate(null_safe_text(text_col), UPPER, LOWER)
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), text.alias("text"))


def groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", table_bytes: int = TABLE_BYTES) -> DataFrame:
    """One row per distinct text: its digest, the id that stays and the number of rows."""
    rows = _normalised(docs, id_col, text_col).select(F.xxhash64("text").alias("h"), F.col("text").cast("binary"), "doc_id")
    met = rows.mapInArrow(_merge_locally(table_bytes), PARTIAL).repartition("h")
    return met.mapInArrow(_grace(table_bytes), GROUPS)


def dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", table_bytes: int = TABLE_BYTES) -> DataFrame:
    """One row per document: the id kept for its text, the group's size, whether it stays."""
    own = _normalised(docs, id_col, text_col).select("doc_id", F.unhex(F.sha2("text", 256)).alias("digest"))
    found = groups(docs, id_col, text_col, table_bytes)
    return own.join(found, "digest").select(
        "doc_id",
        "keep_id",
        "group_size",
        F.coalesce(F.col("doc_id") == F.col("keep_id"), F.col("keep_id").isNull()).alias("kept"),
        F.lower(F.hex("digest")).alias("text_sha256"),
    )


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", table_bytes: int = TABLE_BYTES) -> DataFrame:
    """The rows of `docs` that stay, with all their columns.

    Rows that repeat both id and text share the verdict, so all of them stay or none.
    """
    small_batches(docs.sparkSession)
    names = [f"c{i}" for i in range(len(docs.columns))]
    plain = docs.toDF(*names)
    at, key = names[docs.columns.index(text_col)], names[docs.columns.index(id_col)]
    strings = [n for n, kind in plain.dtypes if kind == "string"]  # as bytes, whatever they hold
    cols = [F.col(n).cast("binary").alias(n) if n in strings else F.col(n) for n in names]
    if at not in strings:
        cols.append(F.col(at).cast("string").cast("binary").alias("key"))
    h = F.xxhash64(F.translate(null_safe_text(at), UPPER, LOWER))
    rows = plain.select(h.alias("h"), F.col(key).cast("long").alias("id"), *cols)
    text_at = names.index(at) if at in strings else len(names)
    met = rows.mapInArrow(lean(_merge_rows(text_at, table_bytes)), WHOLE).repartition("h")
    whole = rows.drop("h", "id").schema
    stay = met.mapInArrow(lean(_grace(table_bytes, partial(RowTable, text_at), _rows_of(to_arrow_schema(whole)))), whole)
    return stay.select(*[(F.col(n).cast("string") if n in strings else F.col(n)).alias(c) for n, c in zip(names, docs.columns)])


ORACLE = """
WITH n AS (SELECT doc_id, translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS t
           FROM documents),
g AS (SELECT t, max(doc_id) AS keep_id, count(*) AS group_size FROM n GROUP BY t)
SELECT doc_id, keep_id, group_size, doc_id = keep_id AS kept, sha256(n.t) AS text_sha256
FROM n JOIN g ON n.t = g.t
"""

"""Quality rules: lines labelled content or boilerplate by a linear-chain random field.

A document's lines are a chain.  Each line has surface features; the field scores a label
for every line and for every pair of neighbouring lines, and Viterbi decoding finds the
best labelling.  A document stays if the share of its word characters that lies in content
lines reaches `least_share`, and if it passes the base rules on length and repetition.

The field is fitted here on a bounded sample of labelled documents (`sample` of them, those
with the smallest hash of their id).  Tasks turn their whole texts into line features, cut into
chains of at most `CHAIN` lines; the driver gets at most `SAMPLE_CHAINS` of these, by hash, and
no text.  Fitting is by maximum likelihood with forward-backward sums, all chains advancing
together.  Lines of good documents are content; in bad documents the lines that a first fit
already tells apart are boilerplate and the rest are left content, since a bad document still
has ordinary lines.

Defined results: a null or empty text has no words and fails the base rules; a null id stays
null; an empty table gives no rows; without usable labels every line is content, so only the
base rules decide; other columns are ignored by `assess` and kept by `keep_good`.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import hash_words, lean, new_cache, small_batches, window_hashes

SYMBOLS = "#*$%&|<>"
LEAST_WORDS, MOST_REPEATED_PCT = 10, 20
LEAST_CONTENT_SHARE = 0.5
#: Labelled documents used for fitting, at most.
SAMPLE_DOCS = 500
#: Lines of a chain that is fitted on, and such chains, at most.
CHAIN, SAMPLE_CHAINS = 64, 2000
_GAPS = " \t\n\x0b\x0c\r"
_SYM, _DIGIT = SYMBOLS.encode(), b"0123456789"
_UPPER = bytes(range(65, 91))
_MARKS = b"!?^~=_\\{}[]"
FEATURES = (
    "bias", "symbols", "some_symbols", "upper", "mostly_upper", "digits", "marks", "few_words", "long_words",
    "same_neighbours", "low_variety", "repeats_line", "sentence_end", "repeats_words",
)


def line_features(line: bytes, words: list[bytes], repeated: bool) -> tuple[float, ...]:
    n, size = len(words), max(1, sum(map(len, words)))
    symbols = (len(line) - len(line.translate(None, _SYM))) / size
    upper = (len(line) - len(line.translate(None, _UPPER))) / size
    digits = (len(line) - len(line.translate(None, _DIGIT))) / size
    marks = (len(line) - len(line.translate(None, _MARKS))) / size
    same = sum(map(bytes.__eq__, words, words[1:])) / n
    kinds = len(set(words)) / n
    return (
        1.0,
        min(1.0, 4 * symbols),
        float(symbols > 0.03),
        upper,
        float(upper > 0.6),
        min(1.0, 4 * digits),
        min(1.0, 4 * marks),
        float(n < 4),
        min(1.0, size / n / 20),
        same,
        max(0.0, 1 - kinds - 0.4) if n > 8 else 0.0,
        float(repeated),
        float(line.rstrip().endswith((b".", b"!", b"?", b":"))),
        float(same > 0.3 and n > 3),
    )


def lines_of(text: bytes) -> tuple[list[tuple[float, ...]], list[int], int]:
    """Features and word characters of the lines that hold words; lines equal to an earlier one."""
    seen: set[bytes] = set()
    feats, chars, dup = [], [], 0
    for line in text.split(b"\n"):
        words = line.split()
        if words:
            again = line in seen
            dup += again
            seen.add(line)
            feats.append(line_features(line, words, again))
            chars.append(sum(map(len, words)))
    return feats, chars, dup


def viterbi(unary: np.ndarray, pair: np.ndarray) -> list[int]:
    """Best labels (1 content, 0 boilerplate) of one chain."""
    (p00, p01), (p10, p11) = pair.tolist()
    back, a, b = [], 0.0, 0.0
    for i, (u0, u1) in enumerate(unary.tolist()):
        if i:
            from0, from1 = a + p00 < b + p10, a + p01 < b + p11
            a, b = (b + p10 if from0 else a + p00) + u0, (b + p11 if from1 else a + p01) + u1
            back.append((from0, from1))
        else:
            a, b = u0, u1
    label = int(b >= a)
    out = [label]
    for step in reversed(back):
        label = int(step[label])
        out.append(label)
    return out[::-1]


def fit_chain(chains: list[np.ndarray], labels: list[np.ndarray], rounds: int = 80, ridge: float = 1e-3):
    """Maximum likelihood of a two-label chain: (features x 2 weights, 2 x 2 pair weights)."""
    n, longest, width = len(chains), max(map(len, chains)), chains[0].shape[1]
    x, y = np.zeros((longest, n, width)), np.zeros((longest, n), int)
    live = np.zeros((longest, n), bool)
    for i, (c, lab) in enumerate(zip(chains, labels)):
        x[: len(c), i], y[: len(c), i], live[: len(c), i] = c, lab, True
    both = live[1:] & live[:-1]
    total = live.sum()
    w, pair = np.zeros((width, 2)), np.zeros((2, 2))
    seen_w = np.stack([np.einsum("tnf,tn->f", x, live & (y == k)) for k in (0, 1)], 1) / total
    seen_p = np.array([[(both & (y[:-1] == a) & (y[1:] == b)).sum() for b in (0, 1)] for a in (0, 1)]) / total
    m, v = [np.zeros_like(w), np.zeros_like(pair)], [np.zeros_like(w), np.zeros_like(pair)]

    def lse(z, axis):
        top = z.max(axis)
        return top + np.log(np.exp(z - np.expand_dims(top, axis)).sum(axis))

    for step in range(1, rounds + 1):
        u = x @ w
        alpha, beta = u.copy(), np.zeros_like(u)
        for t in range(1, longest):
            alpha[t] = u[t] + np.where(both[t - 1][:, None], lse(alpha[t - 1][:, :, None] + pair, 1), 0.0)
        for t in range(longest - 2, -1, -1):
            beta[t] = np.where(both[t][:, None], lse(pair + (u[t + 1] + beta[t + 1])[:, None, :], 2), 0.0)
        norm = lse(alpha + beta, 2)
        node = np.exp(alpha + beta - norm[:, :, None]) * live[:, :, None]
        edge = np.exp(alpha[:-1, :, :, None] + pair + (u[1:] + beta[1:])[:, :, None, :] - norm[:-1, :, None, None])
        grad = [
            seen_w - np.einsum("tnf,tnk->fk", x, node) / total - ridge * w,
            seen_p - (edge * both[:, :, None, None]).sum((0, 1)) / total - ridge * pair,
        ]
        for k, (p, g) in enumerate(zip((w, pair), grad)):
            m[k] = 0.9 * m[k] + 0.1 * g
            v[k] = 0.99 * v[k] + 0.01 * g * g
            p += 0.15 * (m[k] / (1 - 0.9**step)) / (np.sqrt(v[k] / (1 - 0.99**step)) + 1e-8)
    return w, pair


CHAINS = "doc_id long, chain int, features array<double>"


def _chains(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Line features of whole texts, in chains of at most `CHAIN` lines, one line after the other."""
    for batch in batches:
        for key, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
            feats = lines_of((text or "").encode("utf-8", "surrogatepass"))[0]
            rows = [np.array(feats[i : i + CHAIN]).ravel() for i in range(0, len(feats), CHAIN)]
            cols = [pa.array([key] * len(rows), pa.int64()), pa.array(range(len(rows)), pa.int32()), pa.array(rows, pa.list_(pa.float64()))]
            yield pa.RecordBatch.from_arrays(cols, names=["doc_id", "chain", "features"])


def fit(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE_DOCS, id_col: str = "doc_id", text_col: str = "text"):
    """Weights fitted on at most `sample` labelled documents; zeros where labels are of one kind."""
    zero = np.zeros((len(FEATURES), 2)), np.zeros((2, 2))
    marked = labels.where("quality in (0, 1)").select(F.col("doc_id").cast("long"), F.col("quality").cast("int"))
    chosen = dict(map(tuple, marked.orderBy(F.xxhash64("doc_id"), "doc_id", "quality").limit(sample).collect()))
    if not chosen:
        return zero
    rows = docs.where(F.col(id_col).isin(list(chosen))).select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string"))
    line = [F.xxhash64("doc_id", "chain"), F.col("doc_id"), F.col("chain"), F.col("features")]
    found = rows.mapInArrow(lean(_chains), CHAINS).orderBy(*line).limit(SAMPLE_CHAINS).collect()
    chains = [np.array(r["features"]).reshape(-1, len(FEATURES)) for r in found]
    good = [chosen[r["doc_id"]] for r in found]
    if len(set(good)) < 2:
        return zero
    first = [np.full(len(c), g) for c, g in zip(chains, good)]
    w, _ = fit_chain(chains, first, rounds=40)
    line_labels = []
    for c, g in zip(chains, good):
        odds = c @ (w[:, 1] - w[:, 0])
        line_labels.append(np.ones(len(c), int) if g else (odds > 0).astype(int))
    return fit_chain(chains, line_labels)


SCHEMA = (
    "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, "
    "base_failed boolean, kept boolean, content_share double"
)


def _repeat_words(h: np.ndarray) -> int:
    """Words in 5-word windows that occur at least twice in the text."""
    w = window_hashes(h, 5)
    if len(w) < 2:
        return 0
    order = np.argsort(w, kind="stable")
    s = w[order]
    twice = np.zeros(len(w), bool)
    equal = s[1:] == s[:-1]
    if not equal.any():
        return 0
    twice[1:] |= equal
    twice[:-1] |= equal
    cover = np.zeros(len(h) + 1, np.int64)
    starts = order[twice]
    np.add.at(cover, starts, 1)
    np.add.at(cover, starts + 5, -1)
    return int((np.cumsum(cover)[:-1] > 0).sum())


def _assessor(weights, least_share: float):
    w, pair = weights

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache = new_cache()
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                rows = []
                for text in part.column(1).to_pylist():
                    text = text or ""
                    data = text.encode("utf-8", "surrogatepass")
                    words = data.split()
                    n = len(words)
                    repeated = _repeat_words(hash_words(words, cache)) if n > 5 else 0
                    feats, chars, dup = lines_of(data)
                    share = 0.0
                    if feats:
                        kept = viterbi(np.array(feats) @ w, pair)
                        share = sum(c for c, k in zip(chars, kept) if k) / sum(chars)
                    failed = n < LEAST_WORDS or 100 * repeated > MOST_REPEATED_PCT * n
                    rows.append(
                        (n, len(text) - sum(map(text.count, _GAPS)), sum(map(text.count, SYMBOLS)), dup, repeated)
                        + (failed, not failed and share >= least_share, share)
                    )
                kinds = [pa.int64()] * 5 + [pa.bool_()] * 2 + [pa.float64()]
                cols = [part.column(0)] + [pa.array(c, k) for c, k in zip(zip(*rows), kinds)]
                yield pa.RecordBatch.from_arrays(cols, names=[x.split()[0] for x in SCHEMA.split(", ")])

    return run


def assess(docs: DataFrame, weights, least_share: float = LEAST_CONTENT_SHARE, id_col="doc_id", text_col="text") -> DataFrame:
    """One row per document with its measures and verdict."""
    narrow = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    return narrow.mapInArrow(_assessor(weights, least_share), SCHEMA)


def keep_good(docs: DataFrame, weights, least_share: float = LEAST_CONTENT_SHARE, text_col: str = "text") -> DataFrame:
    """The rows of `docs` that stay, all their columns untouched, in one pass without a shuffle."""
    judge = _assessor(weights, least_share)
    at = docs.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                text = batch.column(at)
                probe = pa.RecordBatch.from_arrays([pa.nulls(batch.num_rows, pa.int64()), text], names=["i", "t"])
                verdict = pa.concat_arrays([b.column(7) for b in judge(iter([probe]))])
                yield batch.filter(verdict)

    small_batches(docs.sparkSession)
    return docs.mapInArrow(lean(run), docs.schema)

"""Personal data: base spans by rule, and candidate spans chosen by boosted trees.

Generators of high recall propose overlapping candidates of each kind.  Every candidate gets
format features (length, digits, separators, checksum, octets) and context features (the
characters beside it, a telling word before it).  An ensemble of small regression trees,
boosted on the logistic loss, scores it, and a threshold per kind, calibrated on held-out
examples to a stated precision, decides.  Of chosen candidates that overlap their neighbour in
the text the one with the higher score stays.  Chosen candidates are added to the base spans,
which always stay.

Examples are candidates from the documents themselves, at most `SAMPLE` of them by hash, with
the truth that checksums, octets and digit counts give them, beside generated ones for formats
that the documents may lack.  Trees are fitted on two thirds; a kind's threshold is calibrated
on the held-out third of its document examples if there are enough, else of its generated ones.
The trees become SQL expressions, and the scan is one pass of DataFrame functions without
Python or a shuffle.  All is linear in a text's length but for matches, whose places are summed
in blocks: n matches cost n * `BLOCK` additions and (n / `BLOCK`)^2 copies of a number.

Defined results: a null text counts as empty; a null id stays null; an empty table gives no
rows; spans are in code points, end exclusive; repeated rows are scanned alike; other columns
are ignored.
"""

from __future__ import annotations

import random
from functools import lru_cache

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import null_safe_text

#: The base kinds in their listed order.  Runs are possessive and start at their
#: first character, which changes no match and keeps the search linear.
BASE = {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?:\G|(?<![0-9]))[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9](?:[\x20-]?[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
#: Generators of candidates; a kind may have several.
GENERATORS = (
    (
        "email",
        r"(?:\G|(?<![\p{L}0-9._%+'-]))[\p{L}0-9._%+'-]++ ?(?:@|\[at\]|\(at\)) ?[\p{L}0-9-]++"
        r"(?:(?:\.| ?\[dot\] ?| ?\(dot\) ?)[\p{L}0-9-]++)++",
    ),
    ("ip", r"(?<![0-9.])(?:[0-9]{1,3}\.){3}[0-9]{1,3}(?![0-9]|\.[0-9])"),
    ("card", r"(?<![0-9])[0-9]{16,19}(?![0-9])"),
    ("card", r"(?<![0-9])[0-9]{4}[ -][0-9]{4}[ -][0-9]{4}[ -][0-9]{4}(?![0-9])"),
    ("phone", r"(?:\+[0-9]{1,3}[ .-]?)?\([0-9]{2,4}\)[ .-]?[0-9]{3,4}[ .-][0-9]{3,4}(?![0-9])"),
    ("phone", r"(?<![0-9+.-])(?:\+[0-9]{1,3}[ .-]?)?[0-9]{2,4}[ .-][0-9]{3,4}[ .-][0-9]{3,4}(?![0-9])"),
    ("ssn", r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])"),
    ("iban", r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){3,7}(?: ?[A-Z0-9]{1,3})?(?![A-Za-z0-9])"),
)
KINDS = ("email", "ip", "card", "phone", "ssn", "iban")
FEATURES = ("kind", "length", "digits", "separators", "luhn", "octets", "plus", "paren", "left", "right", "cue", "repeated")
#: Words that announce personal data, by kind.
CUES = {
    "email": "mail|contact|write|reach|kontakt|correo",
    "ip": "ip|addr|host|server|login",
    "card": "card|visa|mastercard|amex|pay|karte|tarjeta|carte",
    "phone": "phone|tel|call|mobile|fax|cell|telefon|appel",
    "ssn": "ssn|social|security",
    "iban": "iban|account|bank|konto|cuenta|compte",
}
LEAST_PRECISION = 0.95
CONTEXT = 24
#: Candidates of the documents used as examples, at most; documents they come from, at most;
#: fewest held-out ones of a kind that calibrate its threshold.
SAMPLE, SAMPLE_DOCS, FEWEST = 4000, 2000, 40
#: Matches whose lengths are summed one by one.
BLOCK = 64


# --- boosted trees ------------------------------------------------------------------------


def _luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = int(c) * (1 + i % 2)
        total += d - 9 if d > 9 else d
    return total % 10 == 0


def _side(c: str) -> int:
    return 0 if not c or c.isspace() else 2 if not (c.isalnum() and c.isascii()) else 1


def example_features(kind: str, text: str, before: str, after: str) -> list[float]:
    """The features of one candidate, as the SQL expressions below give them."""
    import re

    digits = re.sub("[^0-9]", "", text)
    parts = digits and text.split(".")
    octets = bool(parts) and len(parts) == 4 and all(p.isdigit() and int(p) <= 255 for p in parts)
    return [
        KINDS.index(kind), len(text), len(digits), len(re.sub("[^ .-]", "", text)),
        float(bool(digits) and _luhn(digits)), float(octets), float(text.startswith("+")), float("(" in text),
        _side(before[-1:]), _side(after[:1]), float(bool(re.search(CUES[kind], before.lower()))),
        float(len(set(digits)) <= 2),
    ]


def _examples(n: int = 3000, seed: int = 11) -> tuple[list[list[float]], list[int]]:
    """Generated candidates with their truth: what each kind looks like and what resembles it."""
    r = random.Random(seed)
    digit = lambda k: "".join(r.choice("0123456789") for _ in range(k))
    word = lambda k=6: "".join(r.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(r.randint(2, k)))

    def card(good: bool) -> str:
        body = r.choice("3456") + digit(14)
        last = next(c for c in "0123456789" if _luhn(body + c))
        number = body + (last if good else str((int(last) + r.randint(1, 9)) % 10))
        sep = r.choice(["", "", " ", "-"])
        return sep.join(number[i : i + 4] for i in range(0, 16, 4))

    def octet(good: bool) -> str:
        parts = [r.randint(0, 255) for _ in range(4)]
        if not good:
            parts[r.randint(0, 3)] = r.randint(256, 999)
        return ".".join(map(str, parts))

    def phone(good: bool) -> str:
        if good:
            area, sep = r.choice([f"({digit(3)}) ", f"({digit(3)})", digit(3)]), r.choice(" .-")
            area = area if ")" in area else area + sep
            return r.choice(["+1 ", "+44 ", "+49 ", "+33-", ""]) + area + digit(3) + sep + digit(4)
        return r.choice([f"{digit(4)}-{digit(4)}-{digit(3)}", f"{digit(2)}.{digit(3)}.{digit(3)}", f"{digit(3)} {digit(3)} {digit(3)}"])

    def ssn(good: bool) -> str:
        return f"{r.randint(1, 899):03d}-{r.randint(1, 99):02d}-{r.randint(1, 9999):04d}" if good else f"000-{digit(2)}-0000"

    def iban(good: bool) -> str:
        if good:
            gap = r.choice([" ", ""])
            return r.choice(["DE", "FR", "ES", "GB"]) + digit(2) + "".join(gap + digit(4) for _ in range(4)) + gap + digit(2)
        return "".join(r.choice("ABCDEFGHIJKLMNOPQRSTUVWXYZ") for _ in range(2)) + digit(2) + "".join(
            "".join(r.choice("ABCDEFGHIJKLMNOPQRSTUVWXYZ") for _ in range(4)) for _ in range(r.randint(3, 6))
        )

    def email(good: bool) -> str:
        if good:
            return f"{word()}.{digit(2)}{r.choice(['@', ' [at] ', '(at)'])}{word()}{r.choice(['.', ' [dot] '])}{r.choice(['com', 'org', 'net'])}"
        return f"{word()}@{digit(1)}.{digit(1)}"

    makers = {"email": email, "ip": octet, "card": card, "phone": phone, "ssn": ssn, "iban": iban}
    xs, ys = [], []
    for i in range(n):
        kind, good = KINDS[i % len(KINDS)], r.random() < 0.5
        cue = r.choice(CUES[kind].split("|")) + r.choice([": ", " "]) if r.random() < (0.4 if good else 0.1) else word() + " "
        left = cue if good or r.random() < 0.6 else cue + r.choice(["v", "x", "=", "/"])
        right = r.choice([" ", ".", ",", ""]) if good or r.random() < 0.6 else r.choice(["a", "/", "_"])
        xs.append(example_features(kind, makers[kind](good), left, right))
        ys.append(int(good and _side(right[:1]) != 1))
    return xs, ys


class Tree:
    """Depth-two regression tree: (feature, cut, lower, upper), leaves are numbers."""

    __slots__ = ("feature", "cut", "low", "high")

    def __init__(self, feature, cut, low, high):
        self.feature, self.cut, self.low, self.high = feature, cut, low, high


def _grow(x, grad, hess, rows, depth: int, shrink: float):
    import numpy as np

    g, h = grad[rows].sum(), hess[rows].sum()
    leaf = float(shrink * g / (h + 1.0))
    if depth == 0 or len(rows) < 20:
        return leaf
    best = (1e-6, None)
    for f in range(x.shape[1]):
        values = np.unique(x[rows, f])
        for cut in (values[1:] + values[:-1]) / 2 if len(values) <= 40 else np.quantile(values, np.linspace(0.05, 0.95, 20)):
            low = rows[x[rows, f] < cut]
            gl, hl = grad[low].sum(), hess[low].sum()
            gain = gl**2 / (hl + 1) + (g - gl) ** 2 / (h - hl + 1) - g**2 / (h + 1)
            if gain > best[0]:
                best = (gain, (f, float(cut)))
    if best[1] is None:
        return leaf
    f, cut = best[1]
    below = x[rows, f] < cut
    return Tree(f, cut, _grow(x, grad, hess, rows[below], depth - 1, shrink), _grow(x, grad, hess, rows[~below], depth - 1, shrink))


def tree_value(tree, x) -> float:
    while isinstance(tree, Tree):
        tree = tree.low if x[tree.feature] < tree.cut else tree.high
    return tree


def model(found: tuple = (), rounds: int = 30, depth: int = 3, precision: float = LEAST_PRECISION):
    """(trees, threshold of each kind) fitted on generated examples and on `found`, rows of
    (features, truth) of candidates of documents; held-out thirds calibrate the thresholds."""
    return _model(tuple(found), rounds, depth, precision)


@lru_cache(maxsize=4)
def _model(found: tuple, rounds: int, depth: int, precision: float):
    import numpy as np

    xs, ys = _examples()
    made = len(xs)
    x = np.array(xs + [list(f) for f, _ in found])
    y = np.array(ys + [int(t) for _, t in found], float)
    held = np.arange(len(x)) // len(KINDS) % 3 == 2
    real = np.arange(len(x)) >= made
    train = np.nonzero(~held)[0]
    score, trees = np.zeros(len(x)), []
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-score))
        tree = _grow(x, y - p, p * (1 - p), train, depth, 0.3)
        trees.append(tree)
        score += np.array([tree_value(tree, row) for row in x])
    thresholds = {}
    for k, kind in enumerate(KINDS):
        own = np.nonzero(held & real & (x[:, 0] == k))[0]
        if len(own) < FEWEST or not y[own].any():
            own = np.nonzero(held & (x[:, 0] == k))[0]
        order = own[np.argsort(-score[own])]
        hits = np.cumsum(y[order]) / np.arange(1, len(order) + 1)
        ok = np.nonzero(hits >= precision)[0]
        thresholds[kind] = float(score[order[ok[-1]]]) - 1e-9 if len(ok) else float("inf")
    return trees, thresholds


# --- the same in SQL expressions ----------------------------------------------------------


def _matched(text: Column, pattern: str) -> Column:
    """The leftmost non-overlapping matches, each with the length of the gap before it, the end of
    that gap and the beginning of the next."""
    found, between = F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), F.split(text, pattern, -1)
    pieces = F.transform(between, lambda g: F.struct(F.length(g).alias("n"), F.substring(g, -CONTEXT, CONTEXT).alias("end"), F.substring(g, 1, 1).alias("begin")))
    # the pieces are worked out once: the last is dropped on one side, the first on the other
    both = F.zip_with(found, pieces, lambda m, g: F.struct(m.alias("found"), g["n"].alias("gap"), g["end"].alias("before"), g["begin"].alias("begin")))
    return F.zip_with(
        F.filter(both, lambda s: s["found"].isNotNull()), F.filter(both, lambda s, i: i > 0),
        lambda s, after: F.struct(s["found"], s["gap"], s["before"], after["begin"].alias("after")),
    )


def _advance(steps: Column) -> Column:
    return F.aggregate(steps, F.lit(0), lambda at, s: at + s["gap"] + F.length(s["found"]))


def _block_sums(steps: Column) -> Column:
    """What each block of matches advances, gaps included."""
    blocks = F.when(F.size(steps) > 0, F.sequence(F.lit(0), F.floor((F.size(steps) - 1) / F.lit(BLOCK)).cast("int")))
    return F.coalesce(F.transform(blocks, lambda b: _advance(F.slice(steps, b * BLOCK + 1, F.lit(BLOCK)))), F.array().cast("array<int>"))


def _block_starts(sums: Column) -> Column:
    none = F.array(F.lit(0))
    return F.aggregate(sums, none, lambda acc, n: F.concat(acc, F.array(F.element_at(acc, -1) + n)))


def _placed(steps: Column, starts: Column) -> Column:
    """Array of (start, end, found) in code points."""

    def place(step: Column, i: Column) -> Column:
        block = F.floor(i / F.lit(BLOCK)).cast("int")
        at = F.element_at(starts, block + 1) + _advance(F.slice(steps, block * BLOCK + 1, i % BLOCK)) + step["gap"]
        end = at + F.length(step["found"])
        return F.struct(at.alias("start"), end.alias("end"), step["found"].alias("found"), step["before"].alias("before"), step["after"].alias("after"))

    return F.transform(steps, place)


def with_spans(rows: DataFrame, patterns: tuple[tuple[str, str], ...], *keep: str) -> DataFrame:
    """`keep` and a column `spans` with the matches of each pattern in `text`, where `some` holds."""
    matched, sums, starts, placed = _span_columns(rows.sparkSession.sparkContext.applicationId, patterns)
    rows = _once(rows, "m", matched, *keep)  # text ends here
    rows = _once(rows, "b", sums, *keep, "m")
    rows = _once(rows, "b", starts, *keep, "m")
    return _once(rows, "spans", placed, *keep)


@lru_cache(maxsize=4)
def _span_columns(session: str, patterns: tuple[tuple[str, str], ...]) -> tuple[Column, ...]:
    """The columns of `with_spans`, built once: building them takes longer than planning."""
    none = F.array().cast("array<struct<found:string,gap:int,before:string,after:string>>")
    each = lambda of: F.struct(*[of(n, p).alias(n) for n, p in patterns])
    return (
        each(lambda n, p: F.when(F.col("some"), _matched(F.col("text"), p)).otherwise(none)),
        each(lambda n, p: _block_sums(F.col(f"m.{n}"))),
        each(lambda n, p: _block_starts(F.col(f"b.{n}"))),
        each(lambda n, p: _placed(F.col(f"m.{n}"), F.col(f"b.{n}"))),
    )


def _digits(text: Column) -> Column:
    return F.regexp_replace(text, "[^0-9]", "")


def _luhn_sum(text: Column) -> Column:
    figures = F.split(F.reverse(_digits(text)), "")
    worth = F.transform(
        figures,
        lambda c, i: F.when(i % 2 == 0, F.coalesce(c.try_cast("int"), F.lit(0))).otherwise(
            F.element_at(F.array(*map(F.lit, (0, 2, 4, 6, 8, 1, 3, 5, 7, 9))), F.coalesce(c.try_cast("int"), F.lit(0)) + 1)
        ),
    )
    return F.aggregate(worth, F.lit(0), lambda a, b: a + b)


def _octets(text: Column) -> Column:
    parts = F.split(text, r"\.")
    return (F.size(parts) == 4) & F.forall(parts, lambda p: F.coalesce(p.try_cast("int"), F.lit(999)).between(0, 255))


def _base_ok(kind: str, text: Column) -> Column:
    count = F.length(_digits(text))
    return {
        "email": F.lit(True),
        "ip": _octets(text),
        "card": count.between(16, 19) & (_luhn_sum(text) % 10 == 0),
        "phone": count.between(8, 15),
    }[kind]


def _side_of(c: Column) -> Column:
    return F.when((c == "") | c.rlike(r"^\s$"), 0).when(c.rlike("^[A-Za-z0-9]$"), 1).otherwise(2)


def _features(kind: str, s: Column) -> list[Column]:
    """Format and context; the context reaches back to the candidate before, at most."""
    found, digits = s["found"], _digits(s["found"])
    number = lambda b: F.coalesce(b, F.lit(False)).cast("int")
    return [
        F.lit(KINDS.index(kind)), F.length(found), F.length(digits), F.length(F.regexp_replace(found, "[^ .-]", "")),
        number((F.length(digits) > 0) & (_luhn_sum(found) % 10 == 0)), number((F.length(digits) > 0) & _octets(found)),
        number(F.startswith(found, F.lit("+"))), number(F.contains(found, F.lit("("))),
        _side_of(F.substring(s["before"], -1, 1)), _side_of(F.coalesce(s["after"], F.lit(""))), number(F.lower(s["before"]).rlike(CUES[kind])),
        number(F.size(F.array_distinct(F.filter(F.split(digits, ""), lambda c: c != ""))) <= 2),
    ]


def _tree_sql(tree, x: str) -> str:
    if not isinstance(tree, Tree):
        return f"{tree!r}D"
    return f"CASE WHEN {x}[{tree.feature}] < {tree.cut!r}D THEN {_tree_sql(tree.low, x)} ELSE {_tree_sql(tree.high, x)} END"


def _once(df: DataFrame, name: str, value: Column, *keep: str) -> DataFrame:
    """A column worked out once per row, however often it is used later."""
    return df.select(*keep, F.explode(F.array(value)).alias(name))


def _described(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(doc_id, base, described): base spans by kind, and all candidates (kind, start, end, x, found)."""
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), null_safe_text(text_col).alias("text"))
    rows = rows.withColumn("some", F.col("text").rlike(r"[0-9@]|[\[(]at[\])]"))
    proposals = tuple((f"p{i}", pattern) for i, (_, pattern) in enumerate(GENERATORS))
    rows = with_spans(rows, (*BASE.items(), *proposals), "doc_id")
    rows = _once(rows, "both", _candidate_columns(docs.sparkSession.sparkContext.applicationId), "doc_id")
    return rows.select("doc_id", "both.base", F.concat(*[f"both.c.c{i}" for i in range(len(GENERATORS))]).alias("described"))


@lru_cache(maxsize=4)
def _candidate_columns(session: str) -> Column:
    """(base, c): base spans that pass, and candidates with their features, by pattern; built once."""
    passing = lambda k: F.filter(F.col(f"spans.{k}"), lambda s: _base_ok(k, s["found"])).alias(k)

    def described_as(kind: str):
        return lambda s: F.struct(
            F.lit(kind).alias("kind"), s["start"].alias("start"), s["end"].alias("end"),
            F.array(*[x.cast("double") for x in _features(kind, s)]).alias("x"), s["found"].alias("found"),
        )

    of = [F.transform(F.col(f"spans.p{i}"), described_as(kind)).alias(f"c{i}") for i, (kind, _) in enumerate(GENERATORS)]
    return F.struct(F.struct(*map(passing, BASE)).alias("base"), F.struct(*of).alias("c"))


def _truth(kind: str, found: Column) -> Column:
    """What format alone says of a candidate: checksums, octets, ranges and digit counts."""
    digits = _digits(found)
    count = F.length(digits)
    tail = F.regexp_replace(found, " ", "")
    turned = F.split(F.concat(F.substr(tail, F.lit(5)), F.substring(tail, 1, 4)), "")
    value = lambda c: F.coalesce(c.try_cast("int"), F.ascii(c) - 55)
    mod97 = F.aggregate(turned, F.lit(0), lambda a, c: F.when(c == "", a).otherwise((a * F.when(value(c) > 9, 100).otherwise(10) + value(c)) % 97))
    return {
        "email": F.regexp_like(found, F.lit(r"\p{L}{2,}$")),
        "ip": _octets(found),
        "card": count.between(16, 19) & (_luhn_sum(found) % 10 == 0),
        "phone": count.between(8, 15) & (F.startswith(found, F.lit("+")) | F.contains(found, F.lit("(")) | (count == 10)),
        "ssn": ~F.regexp_like(digits, F.lit("^(000|666|9)|^...00|0000$")),
        "iban": mod97 == 1,
    }[kind]


def _distinct_sorted(name: str) -> Column:
    """A sorted array column without repeats."""
    return F.filter(F.col(name), lambda x, i: (i == 0) | ~x.eqNullSafe(F.get(F.col(name), i - 1)))


def examples(docs: DataFrame, most: int = SAMPLE, most_docs: int = SAMPLE_DOCS, id_col: str = "doc_id", text_col: str = "text") -> tuple:
    """(features, truth) of at most `most` candidates of `docs`, those least by hash."""
    line = [F.xxhash64(id_col, F.lit("pii")), F.col(id_col)]
    some = docs.where(F.col(text_col).rlike("[0-9@]")).orderBy(*line).limit(most_docs)
    rows = _described(some, id_col, text_col).select("doc_id", F.explode("described").alias("c"))
    rows = rows.select("doc_id", "c.start", "c.kind", "c.x", "c.found").orderBy(F.xxhash64("doc_id", "start", "kind"), "doc_id", "start", "kind").limit(most)
    true = F.coalesce(*[F.when(F.col("kind") == k, _truth(k, F.col("found"))) for k in KINDS])
    return tuple((tuple(r["x"]), bool(r["true"])) for r in rows.select("x", true.alias("true")).collect())


def scan(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", precision: float = LEAST_PRECISION, fit_on: DataFrame | None = None,
) -> DataFrame:
    """One row per document: counts of the base kinds, a digest of their spans, all spans.

    The trees are fitted on a bounded sample of the candidates of `fit_on`, `docs` if not given."""
    trees, thresholds = model(examples(docs if fit_on is None else fit_on, id_col=id_col, text_col=text_col), precision=precision)
    rows = _described(docs, id_col, text_col)
    total = " + ".join(_tree_sql(tree, "c.x") for tree in trees)
    kinds = ", ".join(f"'{k}'" for k in KINDS)
    scored = F.expr(
        f"transform(described, c -> named_struct('s', c.start, 'e', c.end, 'r', CAST(array_position(array({kinds}), c.kind) AS INT) - 1, 'score', {total}))"
    )
    rows = _once(_once(rows, "described", F.col("described"), "doc_id", "base"), "scored", scored, "doc_id", "base")
    least = lambda c: F.element_at(F.array(*[F.lit(thresholds[k]) for k in KINDS]), c["r"] + 1)
    rows = _once(rows, "passing", F.array_sort(F.filter("scored", lambda c: c["score"] >= least(c))), "doc_id", "base")
    rows = _once(rows, "passing", _distinct_sorted("passing"), "doc_id", "base")

    def stays(c: Column, i: Column) -> Column:
        """No neighbour in start order overlaps it with a higher score (of equal ones the first stays)."""
        before, after = F.get("passing", i - 1), F.get("passing", i + 1)
        beaten = ((before["e"] > c["s"]) & (before["score"] >= c["score"])) | ((after["s"] < c["e"]) & (after["score"] > c["score"]))
        return F.when(~F.coalesce(beaten, F.lit(False)), F.struct(c["r"].alias("r"), c["s"].alias("s"), c["e"].alias("e")))

    def placed_as(kind: str):
        return lambda s: F.struct(F.lit(KINDS.index(kind)).alias("r"), s["start"].alias("s"), s["end"].alias("e"))

    base = F.concat(*[F.transform(F.col(f"base.{k}"), placed_as(k)) for k in BASE])
    chosen = F.filter(F.transform("passing", stays), lambda c: c.isNotNull())
    counts = [F.size(f"base.{k}").cast("long").alias(f"n_{k}") for k in BASE]
    rows = _once(rows, "found", F.struct(F.array_sort(base).alias("base"), F.array_sort(F.concat(base, chosen)).alias("all")), "doc_id", *counts)

    def written(found: str) -> Column:
        kind = lambda s: F.element_at(F.array(*map(F.lit, KINDS)), s["r"] + 1)
        text_of = lambda s: F.concat_ws(":", kind(s), s["s"].cast("string"), s["e"].cast("string"))
        return F.array_join(F.transform(_distinct_sorted(found), text_of), ",")

    return rows.select(
        "doc_id", *[f"n_{k}" for k in BASE],
        F.sha2(written("found.base"), 256).alias("base_sha256"), written("found.all").alias("spans"),
    )

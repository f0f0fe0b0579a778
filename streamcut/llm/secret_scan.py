"""Secret scanning with one minimised deterministic automaton for all rules.

The rules' regular expressions are compiled here: parsed, turned into one nondeterministic
automaton over bytes that may start anywhere, made deterministic by subset construction,
minimised by partition refinement and laid out as one flat transition array over byte
classes.  A text is then scanned for every rule in one pass over its bytes.  No rule spans
a line feed, so lines are the units.  In a line in which a rule accepts, that rule's own
automaton, compiled in the same way but begun at one byte, gives its leftmost non-overlapping
spans: the longest run from each place where it may begin.  It accepts twice, for a match and
for one that is long enough, so the length test comes out of the automaton as well.

Defined results: a null text counts as empty; a null id stays null; an empty table gives no
rows; spans are in code points, end exclusive; a very long text is scanned in one go; repeated
rows are scanned alike; other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections import defaultdict
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Rule:
    """`scan` is the least beginning that shows a match, `match` the whole of it, and `enough` a
    match that passes the length test; `least` is a length that the span must have beside."""

    kind: str
    scan: str
    match: str
    enough: str
    least: int = 0


_KEYWORD = (
    "([pP][aA][sS][sS][wW][oO][rR][dD]|[pP][aA][sS][sS][wW][dD]|[sS][eE][cC][rR][eE][tT]"
    "|[tT][oO][kK][eE][nN]|[aA][pP][iI]_?[kK][eE][yY])[\"']? *[:=] *[\"']?"
)


def _rule(kind: str, head: str, body: str, most: int, least: int = 0) -> Rule:
    """A head followed by a run of `body`; matches with fewer than `most` of it are dropped."""
    return Rule(kind, head + body, head + body + "+", head + body + "{%d}" % most + body + "*", least)


#: The base kinds in their listed order, then further well-known key formats.
RULES = (
    _rule("assign", _KEYWORD, "[A-Za-z0-9+/_.=-]", 12),
    _rule("access", "AKIA", "[A-Z0-9]", 14),
    Rule("hex", "[0-9a-f]{16}", "[0-9a-f]+", "[0-9a-f]{16}[0-9a-f]*"),
    _rule("github", "gh[pousr]_", "[A-Za-z0-9]", 36),
    _rule("slack", "xox[abprs]-", "[A-Za-z0-9-]", 10),
    _rule("google", "AIza", "[A-Za-z0-9_-]", 35),
    _rule("stripe", "[rs]k_(live|test)_", "[A-Za-z0-9]", 16),
    Rule("private_key", *["-----BEGIN [A-Z ]*PRIVATE KEY-----"] * 3),
    Rule("jwt", "eyJ[A-Za-z0-9_-]+[.]eyJ", *["eyJ[A-Za-z0-9_-]+[.]eyJ[A-Za-z0-9_-]+[.][A-Za-z0-9_-]+"] * 2, 40),
)
BASE_KINDS = ("assign", "access", "hex")


# --- regular expressions to automata ------------------------------------------------------


class _Nfa:
    """Thompson automaton: per state its empty moves and its moves on byte sets."""

    def __init__(self):
        self.empty: list[list[int]] = []
        self.moves: list[list[tuple[frozenset, int]]] = []

    def state(self) -> int:
        self.empty.append([])
        self.moves.append([])
        return len(self.empty) - 1


class _Parser:
    """Literals, classes, groups, alternation and the quantifiers ? * + {m} over bytes."""

    def __init__(self, text: str, nfa: _Nfa):
        self.text, self.at, self.nfa = text, 0, nfa

    def build(self) -> tuple[int, int]:
        tree = self._either()
        assert self.at == len(self.text), f"cannot read {self.text[self.at:]!r}"
        return self._emit(tree)

    def _peek(self) -> str:
        return self.text[self.at] if self.at < len(self.text) else ""

    def _take(self) -> str:
        self.at += 1
        return self.text[self.at - 1]

    def _either(self):
        ways = [self._sequence()]
        while self._peek() == "|":
            self._take()
            ways.append(self._sequence())
        return ("or", ways)

    def _sequence(self):
        parts = []
        while self._peek() not in ("", "|", ")"):
            part = self._atom()
            while self._peek() in ("?", "*", "+", "{") and self._peek():
                part = self._quantified(part)
            parts.append(part)
        return ("seq", parts)

    def _quantified(self, part):
        mark = self._take()
        if mark == "{":
            end = self.text.index("}", self.at)
            times, self.at = int(self.text[self.at : end]), end + 1
            return ("seq", [part] * times)
        return {"?": ("or", [part, ("seq", [])]), "*": ("star", part), "+": ("seq", [part, ("star", part)])}[mark]

    def _atom(self):
        c = self._take()
        if c == "(":
            inner = self._either()
            self._take()
            return inner
        if c == "[":
            return ("set", self._klass())
        return ("set", frozenset([ord(self._take() if c == "\\" else c)]))

    def _klass(self) -> frozenset:
        found: set[int] = set()
        while (c := self._take()) != "]":
            if self._peek() == "-" and self.text[self.at + 1] != "]":
                self._take()
                found.update(range(ord(c), ord(self._take()) + 1))
            else:
                found.add(ord(c))
        return frozenset(found)

    def _emit(self, tree) -> tuple[int, int]:
        nfa, (kind, body) = self.nfa, tree
        if kind == "seq":
            first = last = nfa.state()
            for part in body:
                a, b = self._emit(part)
                nfa.empty[last].append(a)
                last = b
            return first, last
        first, last = nfa.state(), nfa.state()
        if kind == "set":
            nfa.moves[first].append((body, last))
        elif kind == "or":
            for part in body:
                a, b = self._emit(part)
                nfa.empty[first].append(a)
                nfa.empty[b].append(last)
        else:  # star
            a, b = self._emit(body)
            nfa.empty[first] += [a, last]
            nfa.empty[b] += [a, last]
        return first, last


@dataclass(frozen=True)
class Automaton:
    """`step[state * classes + class]` is the next row offset; accepting rows come last."""

    byte_class: bytes
    step: tuple[int, ...]
    accepting_from: int
    rules_of: dict[int, int]
    states: int


@lru_cache(maxsize=64)
def compile_rules(patterns: tuple[str, ...], anywhere: bool = True) -> Automaton:
    """One automaton for `patterns`, each of which may begin at any byte, or only at the first."""
    nfa = _Nfa()
    root, goal = nfa.state(), {}
    for i, pattern in enumerate(patterns):
        a, b = _Parser(pattern, nfa).build()
        nfa.empty[root].append(a)
        goal[b] = goal.get(b, 0) | 1 << i

    sets = {s for moves in nfa.moves for s, _ in moves}
    kinds: dict[frozenset, int] = {}
    byte_class = bytes(kinds.setdefault(frozenset(s for s in sets if b in s), len(kinds)) for b in range(256))
    sample = {c: b for b, c in reversed(list(enumerate(byte_class)))}
    width = len(kinds)

    def closure(states) -> frozenset:
        seen, stack = set(states), list(states)
        while stack:
            for t in nfa.empty[stack.pop()]:
                if t not in seen:
                    seen.add(t)
                    stack.append(t)
        return frozenset(seen)

    start = closure([root])
    number, rows, queue = {start: 0}, [], [start]
    for states in queue:
        row = []
        for c in range(width):
            to = {t for s in states for chars, t in nfa.moves[s] if sample[c] in chars}
            nxt = closure(to | {root}) if anywhere else closure(to)
            if nxt not in number:
                number[nxt] = len(number)
                queue.append(nxt)
            row.append(number[nxt])
        rows.append(row)
    accept = []
    for states in queue:
        mask = 0
        for s in states:
            mask |= goal.get(s, 0)
        accept.append(mask)

    block, count = list(accept), 0  # refine the partition by accepted rules until it holds
    while True:
        seen: dict[tuple, int] = {}
        block = [seen.setdefault((block[i], *(block[t] for t in row)), len(seen)) for i, row in enumerate(rows)]
        if len(seen) == count:
            break
        count = len(seen)
    member = {b: i for i, b in reversed(list(enumerate(block)))}
    order = sorted(member, key=lambda b: (accept[member[b]] != 0, b != block[0], b))
    place = {b: at * width for at, b in enumerate(order)}
    step = tuple(place[block[t]] for b in order for t in rows[member[b]])
    plain = sum(1 for b in order if not accept[member[b]])
    hits = {place[b]: accept[member[b]] for b in order if accept[member[b]]}
    return Automaton(byte_class, step, plain * width, hits, len(order))


def lines_hit(data: bytes, machine: Automaton) -> Iterator[tuple[int, bytes, int]]:
    """(offset, line, bit mask of rules) of every line in which a rule accepts."""
    step, edge, rules_of = machine.step, machine.accepting_from, machine.rules_of
    classes = data.translate(machine.byte_class)
    at = 0
    for line in data.split(b"\n"):
        end = at + len(line)
        state = mask = 0
        for c in classes[at:end]:
            state = step[state + c]
            if state >= edge:
                mask |= rules_of[state]
        if mask:
            yield at, line, mask
        at = end + 1


class Extent:
    """A rule's own automaton, and the bytes that a match may begin with."""

    def __init__(self, rule: Rule):
        self.machine = m = compile_rules((rule.match, rule.enough), False)
        self.least = rule.least
        width = max(m.byte_class) + 1
        start = m.step[:width]
        dead = next((s for s in range(0, len(m.step), width) if s not in m.rules_of and set(m.step[s : s + width]) == {s}), -1)
        self.dead = dead
        self.firsts = bytes(b for b in range(256) if start[m.byte_class[b]] != dead)

    def spans(self, line: bytes) -> Iterator[tuple[int, int]]:
        """The leftmost non-overlapping longest matches of a line that are long enough."""
        m, at, size = self.machine, 0, len(line)
        step, edge, rules_of, dead = m.step, m.accepting_from, m.rules_of, self.dead
        classes, starts = line.translate(m.byte_class), set(self.firsts)
        while at < size:
            if line[at] not in starts:
                at += 1
                continue
            state = end = mask = 0
            for i in range(at, size):
                state = step[state + classes[i]]
                if state >= edge:
                    end, mask = i + 1, rules_of[state]
                elif state == dead:
                    break
            if not end:
                at += 1
                continue
            if mask & 2 and end - at >= self.least:
                yield at, end
            at = end


@lru_cache(maxsize=64)
def _extent(rule: Rule) -> Extent:
    return Extent(rule)


def find_secrets(text: str, rules: tuple[Rule, ...] = RULES, machine: Automaton | None = None) -> list[tuple[str, int, int]]:
    """(kind, start, end) of each secret, code points, by rule and then by place."""
    machine = machine or compile_rules(tuple(r.scan for r in rules))
    data = text.encode("utf-8", "surrogatepass")
    found = []
    for at, line, mask in lines_hit(data, machine):
        for i, rule in enumerate(rules):
            if mask >> i & 1:
                found += [(i, at + a, at + b) for a, b in _extent(rule).spans(line)]
    if not found:
        return []
    ascii_only = len(data) == len(text)
    point = (lambda b: b) if ascii_only else (lambda b: len(data[:b].decode("utf-8", "surrogatepass")))
    return [(rules[i].kind, point(a), point(b)) for i, a, b in sorted(found)]


def written(spans: list[tuple[str, int, int]], kinds: tuple[str, ...]) -> str:
    """kind:start:end by start, then kind as listed, comma-joined."""
    rank = {k: i for i, k in enumerate(kinds)}
    return ",".join(f"{k}:{a}:{b}" for k, a, b in sorted(spans, key=lambda s: (s[1], rank[s[0]], s[2])))


SCHEMA = "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string, n_spans long"


def _scanner(rules: tuple[Rule, ...]):
    kinds = tuple(r.kind for r in rules)
    machine = compile_rules(tuple(r.scan for r in rules))  # once, here; tasks get the arrays

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = defaultdict(list)
            for text in batch.column(1).to_pylist():
                spans = find_secrets(text or "", rules, machine)
                base = [s for s in spans if s[0] in BASE_KINDS]
                for kind in BASE_KINDS:
                    out[kind].append(sum(s[0] == kind for s in base))
                out["sha"].append(hashlib.sha256(written(base, kinds).encode()).hexdigest())
                out["spans"].append(written(spans, kinds))
                out["n"].append(len(spans))
            cols = [batch.column(0), *(pa.array(out[k], pa.int64()) for k in BASE_KINDS)]
            cols += [pa.array(out["sha"], pa.string()), pa.array(out["spans"], pa.string()), pa.array(out["n"], pa.int64())]
            yield pa.RecordBatch.from_arrays(cols, names=[x.split()[0] for x in SCHEMA.split(", ")])

    return run


def scan(docs: DataFrame, rules: tuple[Rule, ...] = RULES, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: counts of the base kinds, a digest of their spans, all spans."""
    narrow = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    return narrow.mapInArrow(_scanner(rules), SCHEMA)

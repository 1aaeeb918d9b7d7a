"""Secret scans with one combined deterministic automaton.

The rules' patterns are parsed (a small regular language: literals, classes,
groups, alternation and the usual repeats), joined into one Thompson automaton
over bytes that restarts at every position, made deterministic by subset
construction and minimised by partition refinement. The result is one flat
transition array; a text is scanned for all rules in one pass over its UTF-8
bytes. Where the pass reports that some rule can end, the rule's own anchored
automaton finds the span: the leftmost start whose match ends there, then the
longest end. Spans of one rule never overlap; spans that do not match the rule's
strict pattern as a whole (too short) are dropped after they have consumed their text.

All patterns are ASCII, so byte classes never split a code point. Null texts
count as empty; an empty table gives no rows; other columns are ignored. Time is
linear in a text's length. Ties (equal starts) go by rule order. Repeated rows give
repeated results.
"""

from __future__ import annotations

from array import array
from collections.abc import Callable, Iterator
from dataclasses import dataclass
from functools import lru_cache

_WORD = "A-Za-z0-9"
@dataclass(frozen=True)
class Rule:
    """``strict``: what a found span must match as a whole to be reported; the pattern itself, if empty."""

    name: str
    pattern: str
    strict: str = ""
    ignore_case: bool = False


# --- patterns to a syntax tree ------------------------------------------------------------------------------


def _class_bytes(body: str) -> frozenset[int]:
    out: set[int] = set()
    i = 0
    while i < len(body):
        if i + 2 < len(body) and body[i + 1] == "-":
            out.update(range(ord(body[i]), ord(body[i + 2]) + 1))
            i += 3
        else:
            out.add(ord(body[i]))
            i += 1
    return frozenset(out)


class _Parser:
    """Recursive descent over literals, \\xHH, [...], (...), |, ?, *, +, {n}, {n,} and {n,m}."""

    def __init__(self, text: str, fold: bool):
        self.text, self.at, self.fold = text, 0, fold

    def alternatives(self):
        options = [self.sequence()]
        while self.at < len(self.text) and self.text[self.at] == "|":
            self.at += 1
            options.append(self.sequence())
        return ("alt", options) if len(options) > 1 else options[0]

    def sequence(self):
        items = []
        while self.at < len(self.text) and self.text[self.at] not in "|)":
            items.append(self.repeated(self.atom()))
        return ("cat", items)

    def atom(self):
        c = self.text[self.at]
        self.at += 1
        if c == "(":
            inner = self.alternatives()
            self.at += 1
            return inner
        if c == "[":
            end = self.text.index("]", self.at)
            body, self.at = self.text[self.at : end], end + 1
            return self.bytes(_class_bytes(body))
        if c == "\\":
            c = self.text[self.at]
            self.at += 1
            if c == "x":
                c = chr(int(self.text[self.at : self.at + 2], 16))
                self.at += 2
        return self.bytes(frozenset([ord(c)]))

    def bytes(self, which: frozenset[int]):
        if self.fold:
            which |= {b ^ 32 for b in which if 65 <= b & ~32 <= 90}
        return ("set", which)

    def repeated(self, item):
        if self.at >= len(self.text):
            return item
        c = self.text[self.at]
        if c in "?*+":
            self.at += 1
            return ("rep", item, c == "+", None if c != "?" else 1)
        if c == "{":
            end = self.text.index("}", self.at)
            low, _, high = self.text[self.at + 1 : end].partition(",")
            comma = "," in self.text[self.at : end]
            self.at = end + 1
            return ("rep", item, int(low), (int(high) if high else None) if comma else int(low))
        return item


# --- Thompson automaton -------------------------------------------------------------------------------------


class _Nfa:
    def __init__(self):
        self.moves: list[list[tuple[frozenset[int], int]]] = []
        self.free: list[list[int]] = []

    def state(self) -> int:
        self.moves.append([])
        self.free.append([])
        return len(self.moves) - 1

    def add(self, tree, start: int) -> int:
        """Attach the tree at a state; return the state after it."""
        kind = tree[0]
        if kind == "set":
            end = self.state()
            self.moves[start].append((tree[1], end))
            return end
        if kind == "cat":
            for item in tree[1]:
                start = self.add(item, start)
            return start
        if kind == "alt":
            end = self.state()
            for option in tree[1]:
                first = self.state()
                self.free[start].append(first)
                self.free[self.add(option, first)].append(end)
            return end
        _, item, low, high = tree
        for _ in range(int(low)):
            start = self.add(item, start)
        if high is None:
            loop, end = self.state(), self.state()
            self.free[start].append(loop)
            self.free[loop].append(end)
            self.free[self.add(item, loop)].append(loop)
            return end
        end = self.state()
        for _ in range(high - int(low)):
            self.free[start].append(end)
            start = self.add(item, start)
        self.free[start].append(end)
        return end

    def closure(self, states) -> frozenset[int]:
        seen, todo = set(states), list(states)
        while todo:
            for x in self.free[todo.pop()]:
                if x not in seen:
                    seen.add(x)
                    todo.append(x)
        return frozenset(seen)


@dataclass(frozen=True)
class Dfa:
    """next[state * 256 + byte]; states from ``first_final`` on are final, with the rules that end there."""

    start: int
    next: list[int]
    first_final: int
    ends: dict[int, tuple[int, ...]]

    @property
    def states(self) -> int:
        return len(self.next) // 256


def _byte_classes(nfa: _Nfa) -> tuple[list[int], list[int]]:
    """Bytes that no move tells apart share a class: class of each byte, one byte of each class."""
    sets = list({s for moves in nfa.moves for s, _ in moves})
    of, names = [], {}
    for b in range(256):
        of.append(names.setdefault(tuple(b in s for s in sets), len(names)))
    return of, [of.index(k) for k in range(len(names))]


def determinise(trees: list, restart: bool) -> Dfa:
    """Subset construction over all trees at once, then minimisation by partition refinement.

    restart: the automaton may begin anew at every byte, as for a search.
    """
    nfa = _Nfa()
    root = nfa.state()
    final: dict[int, int] = {}
    for k, tree in enumerate(trees):
        first = nfa.state()
        nfa.free[root].append(first)
        final[nfa.add(tree, first)] = k
    of, sample = _byte_classes(nfa)
    first = nfa.closure([root])
    ids, order, table = {first: 0}, [first], []
    for states in order:
        row = []
        for b in sample:
            to = {t for s in states for which, t in nfa.moves[s] if b in which}
            closed = nfa.closure(to | {root}) if restart else nfa.closure(to)
            if closed not in ids:
                ids[closed] = len(order)
                order.append(closed)
            row.append(ids[closed])
        table.append(row)
    ends = [tuple(sorted({final[s] for s in states if s in final})) for states in order]
    block_of: list[int] = []
    names: dict = {}
    for e in ends:
        block_of.append(names.setdefault(e, len(names)))
    while True:
        names = {}
        refined = [names.setdefault((block_of[s], *[block_of[t] for t in row]), len(names)) for s, row in enumerate(table)]
        if len(names) == len(set(block_of)):
            break
        block_of = refined
    member = {}
    for s, b in enumerate(block_of):
        member.setdefault(b, s)
    renamed = {b: k for k, b in enumerate(sorted(member, key=lambda b: (bool(ends[member[b]]), b)))}
    flat = [0] * (256 * len(member))
    for b, s in member.items():
        row = [renamed[block_of[t]] for t in table[s]]
        flat[256 * renamed[b] : 256 * renamed[b] + 256] = [row[of[x]] for x in range(256)]
    finals = {renamed[b]: ends[s] for b, s in member.items() if ends[s]}
    return Dfa(renamed[block_of[0]], flat, len(member) - len(finals), finals)


def _reverse(tree):
    kind = tree[0]
    if kind == "cat":
        return ("cat", [_reverse(x) for x in reversed(tree[1])])
    if kind == "alt":
        return ("alt", [_reverse(x) for x in tree[1]])
    if kind == "rep":
        return ("rep", _reverse(tree[1]), *tree[2:])
    return tree


# --- scanning -----------------------------------------------------------------------------------------------


class Scanner:
    """All rules compiled: the combined search automaton and, per rule, anchored ones in both directions."""

    def __init__(self, rules: tuple[Rule, ...]):
        self.rules = rules
        trees = [_Parser(r.pattern, r.ignore_case).alternatives() for r in rules]
        self.search = determinise(trees, restart=True)
        self.alone = [determinise([t], restart=True) for t in trees]
        self.onward = [determinise([t], restart=False) for t in trees]
        self.back = [determinise([_reverse(t)], restart=False) for t in trees]
        self.strict = [determinise([_Parser(r.strict, r.ignore_case).alternatives()], restart=False) if r.strict else None for r in rules]
        dead = lambda d: {s for s in range(d.first_final) if set(d.next[256 * s : 256 * s + 256]) == {s}}
        self.dead_on, self.dead_back = [dead(d) for d in self.onward], [dead(d) for d in self.back]
        self._premultiply()

    def _premultiply(self) -> None:
        """States times 256, so that a step is one addition and one look-up."""
        scaled = [256 * s for s in range(self.search.states)]  # one object a state
        self._table = [scaled[s] for s in self.search.next]
        self._mark = 256 * self.search.first_final

    def __getstate__(self) -> dict:
        """For tasks: the driver compiles, and the large table travels packed."""
        state = {k: v for k, v in self.__dict__.items() if k != "_table"}
        d = self.search
        return state | {"search": Dfa(d.start, array("H" if d.states < 1 << 16 else "L", d.next), d.first_final, d.ends)}

    def __setstate__(self, state: dict) -> None:
        self.__dict__.update(state)
        self._premultiply()

    def _leftmost(self, k: int, data: bytes, end: int, floor: int) -> int:
        """The smallest start >= floor of a match of rule k that ends at end, or -1."""
        d, dead, best = self.back[k], self.dead_back[k], -1
        s = d.start
        for i in range(end - 1, floor - 1, -1):
            s = d.next[256 * s + data[i]]
            if s >= d.first_final:
                best = i
            elif s in dead:
                break
        return best

    def _first_end(self, k: int, data: bytes, start: int) -> int:
        """Where the first match of rule k that begins at or after start can end, or past the text."""
        d = self.alone[k]
        s, mark, table = d.start, d.first_final, d.next
        for i in range(start, len(data)):
            s = table[256 * s + data[i]]
            if s >= mark:
                return i + 1
        return len(data) + 1

    def _longest(self, k: int, data: bytes, start: int) -> int:
        d, dead, best = self.onward[k], self.dead_on[k], -1
        s = d.start
        for i in range(start, len(data)):
            s = d.next[256 * s + data[i]]
            if s >= d.first_final:
                best = i + 1
            elif s in dead:
                break
        return best

    def _passes(self, k: int, span: bytes) -> bool:
        if (d := self.strict[k]) is None:
            return True
        s = d.start
        for b in span:
            s = d.next[256 * s + b]
        return s >= d.first_final

    def byte_spans(self, data: bytes) -> list[tuple[int, int, int]]:
        """(start, rule, end) in bytes, by start, then rule.

        After a match of a rule the common automaton may still hold threads of it that began inside the match. Where
        such a thread ends, the rule alone is run from its match onwards to where it can truly end next, and reports
        before that place are passed over; every byte is so read a bounded number of times.
        """
        table, mark, found = self._table, self._mark, []
        resume = [0] * len(self.rules)
        wait = [0] * len(self.rules)
        s = 256 * self.search.start
        for i, b in enumerate(data, 1):
            s = table[s + b]
            if s >= mark:
                for k in self.search.ends[s >> 8]:
                    if i > resume[k] and i >= wait[k]:
                        start = self._leftmost(k, data, i, resume[k])
                        if start < 0:
                            wait[k] = self._first_end(k, data, resume[k])
                            continue
                        end = self._longest(k, data, start)
                        resume[k] = end
                        if self._passes(k, data[start:end]):
                            found.append((start, k, end))
        return sorted(found)

    def spans(self, text: str | None) -> list[tuple[str, int, int]]:
        """(rule, start, end) in code points of the spans that pass their rule's check."""
        if not text:
            return []
        data = text.encode("utf-8", "surrogatepass")
        found = self.byte_spans(data)
        if not found:
            return []
        if len(data) == len(text):
            return [(self.rules[k].name, a, b) for a, k, b in found]
        out, at, chars = [], 0, 0
        for a, k, b in found:
            chars += len(data[at:a].decode("utf-8", "surrogatepass"))
            at = a
            out.append((self.rules[k].name, chars, chars + b - a))
        return out


_ASSIGN = r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?"""
_VALUE = f"[{_WORD}+/_.=-]"

#: Patterns of the three base kinds, then of further credentials in public formats.
RULES = (
    Rule("assign", _ASSIGN + _VALUE + "+", _ASSIGN + _VALUE + "{6,}", ignore_case=True),
    Rule("access", r"AKIA[A-Z0-9]+", r"AKIA[A-Z0-9]{16,}"),
    Rule("hex", r"[0-9a-f]{24,}"),
    Rule("private_key", r"-----BEGIN [A-Z ]*PRIVATE KEY-----"),
    Rule("forge_token", rf"gh[pousr]_[{_WORD}]+", rf"gh[pousr]_[{_WORD}]{{36,}}"),
    Rule("chat_token", rf"xox[abprs]-[{_WORD}-]+", rf"xox[abprs]-[{_WORD}-]{{10,}}"),
    Rule("web_token", rf"eyJ[{_WORD}_-]+\.eyJ[{_WORD}_-]+\.[{_WORD}_-]+"),
)
BASE = ("assign", "access", "hex")


@lru_cache(4)
def scanner(rules: tuple[Rule, ...] = RULES) -> Scanner:
    return Scanner(rules)


def redact(text: str, spans: list[tuple[str, int, int]]) -> str:
    """The text with every span replaced by [KIND]; overlapping spans by the first one's kind."""
    out, at = [], 0
    for kind, a, b in sorted(spans, key=lambda x: (x[1], -x[2])):
        if b <= at:
            continue
        if a >= at:
            out += [text[at:a], f"[{kind.upper()}]"]
        at = b
    return "".join([*out, text[at:]])


def scan_frame(df, text: str = "text", keys: tuple[str, ...] = ("doc_id",), rules: tuple[Rule, ...] = RULES, per_text: Callable | None = None, schema: str | None = None):
    """Scan every row's text; returns the keys and what ``per_text(text, spans)`` gives per row (default: the spans).

    Runs over Arrow batches without an exchange. The scanner is compiled once, by the driver, and sent to the tasks.
    """
    import pyarrow as pa
    from pyspark.sql import types as T

    from keydelta.llm.textvec import slices, tidy

    per_text = per_text or (lambda _, spans: {"spans": [{"kind": k, "start": a, "end": b} for k, a, b in spans]})
    added = T._parse_datatype_string(schema or "spans array<struct<kind:string,start:bigint,end:bigint>>")
    names = [f.name for f in added.fields]
    own = text in keys and dict(df.dtypes)[text] == "string"  # the text goes to the task once
    slim = df.select(*keys) if own else df.select(*keys, df[text].alias("__scanned"))
    at = keys.index(text) if own else len(keys)
    out = T.StructType([*[slim.schema[k] for k in keys], *added.fields])
    from pyspark.sql.pandas.types import to_arrow_schema

    arrow = to_arrow_schema(out)
    compiled = df.sparkSession.sparkContext.broadcast(scanner(rules))  # a size that the rules fix

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scan = compiled.value
        for whole in batches:
            for batch in slices(whole, at):
                rows = [per_text(t, scan.spans(t)) for t in batch.column(at).to_pylist()]
                cols = [batch.column(i) for i in range(len(keys))]
                cols += [pa.array([r[n] for r in rows], type=arrow.field(len(keys) + i).type) for i, n in enumerate(names)]
                yield pa.RecordBatch.from_arrays([c.cast(f.type) for c, f in zip(cols, arrow, strict=True)], schema=arrow)

    return slim.mapInArrow(tidy(run), out)

"""SentencePiece encoding and decoding with seeded merge-dropout.

Encoding follows a merge-type model: a text becomes characters, spaces become
U+2581 after one is put in front, and an agenda of neighbouring symbols whose
union is a piece is worked off best score first, leftmost first among equals.
With dropout, a candidate that comes up is skipped for good when the keyed hash
of (seed, doc_id, copy, which unit of the text, where the candidate begins,
splits and ends) falls under the rate. The decision belongs to the candidate and
not to the moment it comes up, so encodings agree between runs, machines and
orders of processing. Rate 0 gives the library's own encoding. What is no piece
becomes byte pieces.

No piece of such a model spans a space that follows another character, so texts
are cut there into units. Every occurrence of a unit has coins of its own; what
is shared is the merging under a given set of dropped candidates (an outcome),
with the candidates that it merges. An occurrence starts at the outcome
without drops and throws its coins; drops lead to the outcome of these drops,
where candidates that are merged only now have their coins thrown, until nothing
more is dropped. This ends where merging with the coins at hand would end, since
the last outcome drops exactly those of its candidates whose coins say so. Long
units, and rare ones of which something is dropped, are merged with their coins
at once, to the same result. New outcomes of a batch are merged together, one
numpy step per round.

A literal U+2581 in a text is written as its bytes, so decoding gives back every
text exactly. Null text gives null ids and decodes to null; the empty text has
no ids. Repeated rows get equal ids unless ``copy`` tells them apart; null doc_id
counts as 0; an empty table gives no rows; other columns are ignored. Units of
very many characters (a text without spaces is one) are merged by a heap, in
time near linear in their length.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from keydelta.llm.textvec import mix64, slices, tidy

SPACE = "▁"
NONE = np.int32(-1)
LONG = 31  # units of more characters, and outcomes of more candidates than MASK, share no merging
MASK = 40
CHUNK = 8_000  # units merged together
HEAP = 400  # units of more characters are merged one by one
HOT = 16  # occurrences in a batch from which on a unit's outcomes with drops are kept
#: Stands for a literal U+2581 of a text inside units; a lone surrogate cannot occur in one.
_MARK = "\ud800"


class _Rows:
    """Values appended in chunks, read as one array."""

    def __init__(self, dtype: np.dtype):
        self.size, self.room = 0, np.zeros(1 << 12, dtype)

    def append(self, values: np.ndarray) -> None:
        if self.size + len(values) > len(self.room):
            self.room = np.concatenate([self.room[: self.size], np.zeros(max(len(values), self.size), self.room.dtype)])
        self.room[self.size : self.size + len(values)] = values
        self.size += len(values)


def _ragged(starts: np.ndarray, lens: np.ndarray) -> np.ndarray:
    """starts[0], starts[0] + 1, ... for lens[0] places, then those of the next row."""
    return np.arange(lens.sum()) + np.repeat(starts - (np.cumsum(lens) - lens), lens)


def _heads(place: np.ndarray, salt: np.ndarray, rate: float) -> np.ndarray:
    """Whether the coin of each candidate says that it is dropped; a salt is a hash of its own already."""
    return (mix64(place * np.uint64(0x9E3779B97F4A7C15) + salt) >> np.uint64(11)) < np.uint64(int(rate * (1 << 53)))


def _mix(x: int) -> int:
    """mix64 of one number."""
    most = (1 << 64) - 1
    x = (x ^ x >> 30) * 0xBF58476D1CE4E5B9 & most
    x = (x ^ x >> 27) * 0x94D049BB133111EB & most
    return x ^ x >> 31


def _short(unit: int, place: int) -> int:
    """A candidate of a short unit among those of several units."""
    return (unit << 15) | (place >> 42 << 10) | ((place >> 21 & 31) << 5) | (place & 31)


class PieceCodec:
    def __init__(self, model: str, rate: float = 0.0, seed: int = 0, cache: int = 300_000):
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=model)
        n = sp.get_piece_size()
        self.pieces = [sp.id_to_piece(i) for i in range(n)]
        scores = [sp.get_score(i) for i in range(n)]
        special = {i for i in range(n) if sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i)}
        self.byte_id = np.zeros(256, np.int32)
        self.raw: list[bytes] = []
        self.is_byte = np.zeros(n, bool)
        for i, p in enumerate(self.pieces):
            if sp.is_byte(i):
                b = int(p[3:5], 16)
                self.byte_id[b] = i
                self.is_byte[i] = True
                self.raw.append(bytes([b]))
            else:
                self.raw.append(b"" if i in special else p.replace(SPACE, " ").encode())
        normal = {p: i for i, p in enumerate(self.pieces) if i not in special and not self.is_byte[i]}
        if any(SPACE in p.lstrip(SPACE) or "\n" in p for p in normal):
            raise ValueError("a piece of this model spans a space or a line end")
        self.char_id = np.full(0x110000, NONE, np.int32)
        for p, i in normal.items():
            if len(p) == 1:
                self.char_id[ord(p)] = i
        # Every way to make a piece of two pieces: key left * n + right -> (rank of the union, union).
        keys, unions = [], []
        for p, i in normal.items():
            for k in range(1, len(p)):
                a, b = normal.get(p[:k]), normal.get(p[k:])
                if a is not None and b is not None:
                    keys.append(a * n + b)
                    unions.append(i)
        order = np.argsort(np.array(keys, np.int64))
        self.keys, self.unions = np.array(keys, np.int64)[order], np.array(unions, np.int32)[order]
        self._place_unions()
        by_score: dict[float, int] = {}
        self.rank = np.full(n, np.iinfo(np.int32).max, np.int32)
        for i in sorted(normal.values(), key=lambda i: -scores[i]):
            self.rank[i] = by_score.setdefault(scores[i], len(by_score))
        self.n, self.rate, self.seed, self.most = n, rate, seed, cache
        self._by_key: dict[int, int] | None = None
        self._forget()

    def _forget(self) -> None:
        """No outcome is known. Number 0 stands for units that are merged at once."""
        self.root: dict[str, int] = {}
        self.child: dict[int, int] = {}  # (outcome << MASK | which of its candidates are dropped) -> outcome
        self.of: list[str] = [""]
        self.drops: list[tuple[int, ...]] = [()]
        self.ids, self.ids_len = _Rows(np.dtype("<u2")), _Rows(np.dtype(np.int64))
        self.tests, self.tests_len = _Rows(np.dtype(np.uint64)), _Rows(np.dtype(np.int64))
        self.ids_len.append(np.zeros(1, np.int64))
        self.tests_len.append(np.zeros(1, np.int64))

    # --- merging -------------------------------------------------------------------------------------------

    def _union(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Piece made of each pair, or -1."""
        want = np.where((left >= 0) & (right >= 0), left.astype(np.int64) * self.n + right, -2)
        at = self._slot(want)
        found = self.slot_key[at]
        made = np.where(found == want, self.slot_union[at], NONE)
        on = np.flatnonzero((found != want) & (found >= 0) & (want >= 0))
        while len(on):  # the slot is another pair's: the next one
            at = (at[on] if len(at) == len(made) else at) + 1 & self.slot_most
            found, sought = self.slot_key[at], want[on]
            made[on] = np.where(found == sought, self.slot_union[at], NONE)
            more = (found != sought) & (found >= 0)
            on, at = on[more], at[more]
        return made

    def _slot(self, want: np.ndarray) -> np.ndarray:
        return ((want.view(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(self.slot_shift)).astype(np.int64)

    def _place_unions(self) -> None:
        """Unions by hashed key, at most a quarter of the slots taken; a taken slot leads to the next."""
        bits = max(4, (4 * len(self.keys)).bit_length())
        self.slot_shift, self.slot_most = 64 - bits, (1 << bits) - 1
        self.slot_key, self.slot_union = np.full(1 << bits, -1, np.int64), np.full(1 << bits, NONE, np.int32)
        left, at = np.arange(len(self.keys)), self._slot(self.keys)
        while len(left):
            free = self.slot_key[at] < 0
            which, first = np.unique(at[free], return_index=True)
            got = left[free][first]
            self.slot_key[which], self.slot_union[which] = self.keys[got], self.unions[got]
            rest = self.slot_key[at] != self.keys[left]
            left, at = left[rest], at[rest] + 1 & self.slot_most

    def merge_units(self, units: list[str], salt: np.ndarray | None = None, drops: list[tuple[int, ...]] | None = None):
        """Ids of all units in a row and their numbers; the units' agendas advance together, one merge per unit and round.

        Candidates are dropped by the coins of each unit's salt, or as listed per unit (units of LONG characters at
        most); then the candidates that were merged are given too, in a row, and their numbers.
        """
        chars, lens = self._characters(units)
        if len(units) and lens.max() <= LONG:
            return self._merge_short(chars, lens, salt, drops)
        sym = self.char_id[chars]
        unit = np.repeat(np.arange(len(units)), lens)
        first = np.cumsum(lens) - lens
        begin = np.arange(len(chars)) - first[unit]  # where each symbol begins in its unit
        stop = begin + 1
        dropped = None if drops is None else np.array(sorted(_short(k, p) for k, d in enumerate(drops) for p in d), np.int64)
        came: list[tuple[np.ndarray, np.ndarray]] = []
        final: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
        pair = np.full(len(sym), NONE, np.int32)  # the agenda: union of each symbol with its successor, or none

        def placed(at: np.ndarray) -> np.ndarray:
            """Where the candidates at these symbols begin, split and end in their units."""
            return (begin[at].astype(np.uint64) << np.uint64(42)) ^ (stop[at].astype(np.uint64) << np.uint64(21)) ^ stop[at + 1].astype(np.uint64)

        def offer(at: np.ndarray) -> None:
            """Put the candidates that begin at these symbols on the agenda, unless dropped."""
            at = at[(at >= 0) & (at + 1 < len(sym))]
            at = at[unit[at] == unit[at + 1]]
            made = self._union(sym[at], sym[at + 1])
            if salt is not None or dropped is not None:
                which = np.flatnonzero(made >= 0)
                of, to = unit[at[which]], at[which]
                if dropped is None:
                    made[which[_heads(placed(to), salt[of], self.rate)]] = NONE
                elif len(dropped):
                    short = (of << 15) | (begin[to] << 10) | (stop[to] << 5) | stop[to + 1]
                    gone = dropped[np.minimum(np.searchsorted(dropped, short), len(dropped) - 1)] == short
                    made[which[gone]] = NONE
            pair[at] = made

        offer(np.arange(len(sym)))
        while len(at := np.flatnonzero(pair >= 0)):
            # of each unit the candidate of lowest rank, leftmost among equals
            of = unit[at]
            starts = np.flatnonzero(np.concatenate([[True], of[1:] != of[:-1]]))
            best = np.minimum.reduceat((self.rank[pair[at]].astype(np.int64) << 32) | at, starts) & 0xFFFFFFFF
            if dropped is not None:
                came.append((unit[best], placed(best)))
            sym[best] = pair[best]
            stop[best] = stop[best + 1]
            busy = np.zeros(len(units), bool)
            busy[of] = True
            keep = busy[unit]
            if not keep.all():  # units without candidates are done
                final.append((unit[~keep], begin[~keep], sym[~keep]))
            pair[best - 1] = np.where(best > 0, NONE, pair[best - 1])
            pair[best] = NONE
            keep[best + 1] = False
            now = (np.cumsum(keep) - 1)[best]
            sym, unit, begin, stop, pair = sym[keep], unit[keep], begin[keep], stop[keep], pair[keep]
            offer(np.concatenate([now - 1, now]))
        final.append((unit, begin, sym))
        unit, begin, sym = (np.concatenate(x) for x in zip(*final, strict=True))
        order = np.lexsort((begin, unit))
        unit, begin, sym = unit[order], begin[order], sym[order]
        counts = np.bincount(unit, minlength=len(units))
        flat, counts = self._with_bytes(sym, unit, chars[first[unit] + begin], counts)
        if dropped is None:
            return flat, counts
        of, place = (np.concatenate(x) for x in zip((np.zeros(0, np.int64), np.zeros(0, np.uint64)), *came, strict=True))
        return flat, counts, place[np.argsort(of, kind="stable")], np.bincount(of, minlength=len(units))

    @staticmethod
    def _characters(units: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Code points of all units in a row, and their numbers."""
        return np.frombuffer("".join(units).encode("utf-32-le", "surrogatepass"), "<u4"), np.fromiter(map(len, units), np.int64, len(units))

    def _merge_short(self, chars: np.ndarray, lens: np.ndarray, salt: np.ndarray | None, drops: list[tuple[int, ...]] | None):
        """As merge_units for units of LONG characters at most: a column per unit, a row per character, symbols linked.

        What a round touches is the symbols it merges and the least of each column; rows behind the last stand for what
        is before a unit and behind it.
        """
        n, most = len(lens), int(lens.max())
        dropped = None if drops is None else np.array(sorted(_short(k, p) for k, d in enumerate(drops) for p in d), np.int64)
        sym = np.full((most + 2, n), NONE, np.int32)
        inside = np.arange(most)[None] < lens[:, None]
        sym[:most].T[inside] = self.char_id[chars]
        sym = sym.ravel()
        stop = np.repeat(np.arange(1, most + 3), n)  # where each symbol ends, which is where the next one begins
        before = np.repeat(np.arange(-1, most + 1), n)
        before[:n] = most + 1
        pair = np.full((most + 2) * n, NONE, np.int32)
        never = np.int32(np.iinfo(np.int32).max)
        agenda = np.full((most + 2, n), never, np.int32)  # rank and beginning of each candidate; columns of units at work

        def placed(col: np.ndarray, p: np.ndarray, r: np.ndarray) -> np.ndarray:
            return (p.astype(np.uint64) << np.uint64(42)) ^ (r.astype(np.uint64) << np.uint64(21)) ^ stop[r * n + col].astype(np.uint64)

        def offer(col: np.ndarray, p: np.ndarray, r: np.ndarray) -> np.ndarray:
            """Agenda entries of the candidates of the symbols at p and, behind them, r."""
            at = p * n + col
            made = self._union(sym[at], sym[r * n + col])
            which = np.flatnonzero(made >= 0)
            if len(which) and (salt is not None or dropped is not None and len(dropped)):
                c, b, m = col[which], p[which], r[which]
                if dropped is None:
                    made[which[_heads(placed(c, b, m), salt[c], self.rate)]] = NONE
                else:
                    short = (c << 15) | (b << 10) | (m << 5) | stop[m * n + c]
                    made[which[dropped[np.minimum(np.searchsorted(dropped, short), len(dropped) - 1)] == short]] = NONE
            pair[at] = made
            return np.where(made >= 0, (self.rank[made] << 5) | p.astype(np.int32), never)

        every, came = np.arange(n), []
        for p in range(most - 1):
            agenda[p] = offer(every, np.full(n, p), np.full(n, p + 1))
        col = every  # units at work, by column of the agenda
        while True:
            best = agenda[:most].min(axis=0)
            busy = np.flatnonzero(best != never)
            if not len(busy):
                break
            if 2 * len(busy) < len(col):
                agenda, col, best = np.ascontiguousarray(agenda[:, busy]), col[busy], best[busy]
                busy = np.arange(len(col))
            own, p = col[busy], (best[busy] & 31).astype(np.int64)
            at = p * n + own
            r = stop[at]
            if dropped is not None:
                came.append((own, placed(own, p, r)))
            gone = r * n + own
            q = stop[gone]
            sym[at], sym[gone], stop[at], before[q * n + own] = pair[at], -2, q, p
            b = before[at]
            flat, width = agenda.reshape(-1), len(col)
            flat[r * width + busy] = never
            flat[p * width + busy] = offer(own, p, q)
            flat[b * width + busy] = offer(own, b, p)
        end = sym.reshape(-1, n)[:most].T
        stay = inside & (end != -2)
        which = np.flatnonzero(stay.ravel())
        flat = np.ascontiguousarray(end).ravel()[which]
        unit, first = which // most, np.cumsum(lens) - lens
        flat, counts = self._with_bytes(flat, unit, chars[first[unit] + which % most], stay.sum(axis=1))
        if dropped is None:
            return flat, counts
        of, place = (np.concatenate(x) for x in zip((np.zeros(0, np.int64), np.zeros(0, np.uint64)), *came, strict=True))
        return flat, counts, place[np.argsort(of, kind="stable")], np.bincount(of, minlength=n)

    def _with_bytes(self, sym: np.ndarray, unit: np.ndarray, begins: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The ids, with the byte pieces of each character that is no piece, and their numbers; begins: each symbol's first character."""
        flat, unknown = sym.astype("<u2"), np.flatnonzero(sym < 0)
        if not len(unknown):
            return flat, counts
        raw = [chr(c).replace(_MARK, SPACE).encode() for c in begins[unknown].tolist()]
        sizes = np.ones(len(flat), np.int64)
        sizes[unknown] = [len(x) for x in raw]
        out = np.repeat(flat, sizes)
        out[_ragged((np.cumsum(sizes) - sizes)[unknown], sizes[unknown])] = self.byte_id[np.frombuffer(b"".join(raw), np.uint8)].astype("<u2")
        return out, counts + np.bincount(unit[unknown], weights=sizes[unknown] - 1, minlength=len(counts)).astype(np.int64)

    def merge_long(self, unit: str, salt: int) -> tuple[np.ndarray, np.ndarray]:
        """As merge_units for one long unit: the agenda is a heap, so time is near linear in its length."""
        chars = np.frombuffer(unit.encode("utf-32-le", "surrogatepass"), "<u4")
        n = len(chars)
        first = self.char_id[chars]
        made = self._union(first[:-1], first[1:])
        at = np.flatnonzero(made >= 0).astype(np.uint64)
        if self.rate:
            one, two = np.uint64(1), np.uint64(2)
            gone = _heads((at << np.uint64(42)) ^ ((at + one) << np.uint64(21)) ^ (at + two), np.full(len(at), salt, np.uint64), self.rate)
            made[at[gone].astype(np.int64)] = NONE
        sym, pair = first.tolist(), [*made.tolist(), -1]
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        rank, union, pieces, most = self.rank, self._unions(), self.n, (1 << 64) - 1
        few = int(self.rate * (1 << 53))
        agenda = [(int(rank[p]), i, p) for i, p in enumerate(pair) if p >= 0]
        heapq.heapify(agenda)

        def offer(i: int) -> None:
            j = after[i]
            p = union.get(sym[i] * pieces + sym[j], -1) if sym[i] >= 0 and sym[j] >= 0 else -1
            if p >= 0 and few:
                place = ((i << 42) ^ (j << 21) ^ after[j]) & most
                if _mix(place * 0x9E3779B97F4A7C15 + salt & most) >> 11 < few:
                    p = -1
            pair[i] = p
            if p >= 0:
                heapq.heappush(agenda, (int(rank[p]), i, p))

        while agenda:
            _, i, p = heapq.heappop(agenda)
            if pair[i] != p:
                continue  # one of the two symbols is in another union by now
            j = after[i]
            sym[i], pair[i], pair[j] = p, -1, -1
            sym[j] = -2
            after[i] = after[j]
            if after[i] < n:
                before[after[i]] = i
                offer(i)
            if before[i] >= 0:
                pair[before[i]] = -1
                offer(before[i])
        out: list[int] = []
        for i, x in enumerate(sym):
            if x >= 0:
                out.append(x)
            elif x == -1:
                out += self.byte_id[np.frombuffer(chr(chars[i]).replace(_MARK, SPACE).encode(), np.uint8)].tolist()
        return np.array(out, "<u2"), np.array([len(out)], np.int64)

    def _unions(self) -> dict[int, int]:
        if self._by_key is None:
            self._by_key = dict(zip(self.keys.tolist(), self.unions.tolist(), strict=True))
        return self._by_key

    def _learn(self, units: list[str], drops: list[tuple[int, ...]]) -> range:
        """Numbers of new outcomes."""
        number = len(self.of)
        for i in range(0, len(units), CHUNK):
            flat, counts, tests, n_tests = self.merge_units(units[i : i + CHUNK], drops=drops[i : i + CHUNK])
            self.ids.append(flat)
            self.tests.append(tests)
            self.ids_len.append(counts)
            self.tests_len.append(n_tests)
            self.of += units[i : i + CHUNK]
            self.drops += drops[i : i + CHUNK]
        return range(number, len(self.of))

    # --- texts ---------------------------------------------------------------------------------------------

    def encode_batch(self, texts: list[str | None], docs: list[int], copies: list[int] | None = None) -> list[bytes | None]:
        names, which, n_units = self._cut(texts)
        if len(self.of) > self.most:
            self._forget()
        new = sorted((u for u in names if u not in self.root), key=len)
        short = [u for u in new if len(u) <= LONG]
        self.root.update(dict.fromkeys(new[len(short) :], 0))
        if short:
            self.root.update(zip(short, self._learn(short, [()] * len(short)), strict=True))
        at = np.fromiter(map(self.root.__getitem__, names), np.int64, len(names))[which]
        doc = mix64(np.array(docs, np.int64).view(np.uint64) + mix64(np.array([self.seed], np.int64).view(np.uint64)))
        doc = mix64(doc ^ mix64(np.array(copies or [0] * len(docs), np.int64).view(np.uint64)))
        place = _ragged(np.zeros(len(n_units), np.int64), n_units).astype(np.uint64)
        salt = mix64(np.repeat(doc, n_units) + place * np.uint64(0x9E3779B97F4A7C15))
        live = np.arange(len(which)) if self.rate else np.zeros(0, np.int64)
        at_once = [np.flatnonzero(at == 0)]
        often = np.bincount(at)[at] >= HOT if len(at) else np.zeros(0, bool)
        while len(live):
            tests_len = self.tests_len.room[: self.tests_len.size]
            starts = np.cumsum(tests_len) - tests_len
            alone = tests_len[at[live]] > MASK
            at_once.append(live[alone])
            live = live[~alone & (tests_len[at[live]] > 0)]
            masks = np.zeros(len(live), np.int64)
            for i in range(0, len(live), 1 << 15):
                node = at[live[i : i + (1 << 15)]]
                n = tests_len[node]
                coins = _heads(self.tests.room[_ragged(starts[node], n)], np.repeat(salt[live[i : i + (1 << 15)]], n), self.rate)
                bit = np.int64(1) << _ragged(np.zeros(len(n), np.int64), n)
                if len(n):
                    masks[i : i + (1 << 15)] = np.add.reduceat(np.where(coins, bit, 0), np.cumsum(n) - n)
            at_once.append(live[(masks != 0) & ~often[live]])
            hit = (masks != 0) & often[live]
            live, masks = live[hit], masks[hit]
            keys, back = np.unique((at[live] << MASK) | masks, return_inverse=True)
            missing = [k for k in keys.tolist() if k not in self.child]
            if missing:
                units, drops = [], []
                for k in missing:
                    number, mask = k >> MASK, k & ((1 << MASK) - 1)
                    tests = self.tests.room[starts[number] : starts[number] + tests_len[number]].tolist()
                    units.append(self.of[number])
                    drops.append((*self.drops[number], *(p for b, p in enumerate(tests) if mask >> b & 1)))
                self.child.update(zip(missing, self._learn(units, drops), strict=True))
            if len(keys):
                at[live] = np.fromiter(map(self.child.__getitem__, keys.tolist()), np.int64, len(keys))[back]
        lens = self.ids_len.room[: self.ids_len.size]
        starts, known = np.cumsum(lens) - lens, self.ids.room[: self.ids.size]
        once = np.unique(np.concatenate(at_once))
        if len(once):
            sizes = np.fromiter(map(len, names), np.int64, len(names))[which[once]]
            order = np.argsort(sizes, kind="stable")
            once = once[order]
            n_least, n_short = np.searchsorted(sizes[order], (LONG, HEAP), side="right").tolist()
            cuts = [*range(0, n_least, CHUNK), *range(n_least, n_short, CHUNK), n_short]
            parts = [self.merge_units([names[i] for i in which[once[a:b]].tolist()], salt[once[a:b]] if self.rate else None) for a, b in zip(cuts[:-1], cuts[1:], strict=True)]
            parts += [self.merge_long(names[which[i]], int(salt[i])) for i in once[n_short:].tolist()]
            own, counts = (np.concatenate(x) for x in zip(*parts, strict=True))
            at[once] = len(lens) + np.arange(len(once))
            starts, lens = np.concatenate([starts, len(known) + np.cumsum(counts) - counts]), np.concatenate([lens, counts])
            known = np.concatenate([known, own])
        out = known[_ragged(starts[at], lens[at])].tobytes()
        ends = np.concatenate([[0], np.cumsum(lens[at])])[np.concatenate([[0], np.cumsum(n_units)])] * 2
        return [None if t is None else out[a:b] for t, a, b in zip(texts, ends[:-1].tolist(), ends[1:].tolist(), strict=True)]

    @staticmethod
    def _cut(texts: list[str | None]) -> tuple[list[str], np.ndarray, np.ndarray]:
        """Distinct units of all texts, which of them each unit is, and how many units each text has.

        A unit begins at a space behind another character and behind line ends; it is told apart by its bytes.
        """
        data = [(" " + t).encode("utf-8", "surrogatepass") if t else b"" for t in texts]
        whole = b"".join(data)
        raw, sizes = np.frombuffer(whole, np.uint8), np.fromiter(map(len, data), np.int64, len(data))
        ends = np.cumsum(sizes)
        space, line = raw == 32, raw == 10
        begins = space.copy()
        begins[1:] &= ~space[:-1]
        begins[1:] |= line[:-1] & ~line[1:]
        begins[(ends - sizes)[sizes > 0]] = True
        starts = np.flatnonzero(begins)
        offsets = np.append(starts, len(raw)).astype(np.int64)
        coded = pa.Array.from_buffers(pa.large_binary(), len(starts), [None, pa.py_buffer(offsets), pa.py_buffer(whole)]).dictionary_encode()
        names = [u.decode("utf-8", "surrogatepass") for u in coded.dictionary.to_pylist()]
        if SPACE.encode() in whole:
            names = [u.replace(SPACE, _MARK) for u in names]
        return [u.replace(" ", SPACE) for u in names], np.asarray(coded.indices), np.diff(np.searchsorted(starts, ends), prepend=0)

    @classmethod
    def _units(cls, text: str) -> list[str]:
        names, which, _ = cls._cut([text])
        return [names[i] for i in which.tolist()]

    def decode(self, ids: bytes | None) -> str | None:
        if ids is None:
            return None
        if not ids:
            return ""
        raw = self.raw
        data = b"".join([raw[i] for i in np.frombuffer(ids, "<u2").tolist()])
        return data.decode("utf-8", "surrogatepass")[1:]


@lru_cache(4)
def codec(model: str, rate: float, seed: int, cache: int) -> PieceCodec:
    """One per worker process and setting, so that its cache outlives a task."""
    return PieceCodec(model, rate, seed, cache)


def encode(docs: DataFrame, model: str, rate: float = 0.1, seed: int = 17, text: str = "text", key: str = "doc_id", keep: tuple[str, ...] = (), cache: int = 300_000, copy: Column | None = None) -> DataFrame:
    """key, the kept columns, and piece_ids (binary, little-endian uint16); no exchange. ``cache``: outcomes that a
    worker knows before it forgets them; fewer cost time, more cost memory. ``copy``: number that tells rows of one key apart."""
    number = lambda c: F.coalesce(c.cast("long"), F.lit(0).cast("long"))
    slim = docs.select(F.col(key), *keep, F.col(text).alias("__text"), number(F.col(key)).alias("__doc"), number(F.lit(0) if copy is None else copy).alias("__copy"))
    names = [key, *keep]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = codec(model, rate, seed, cache)
        for whole in batches:
            for b in slices(whole, len(names), 2 << 20):
                ids = own.encode_batch(*(b.column(len(names) + k).to_pylist() for k in range(3)))
                yield pa.RecordBatch.from_arrays([*b.columns[: len(names)], pa.array(ids, pa.binary())], names=[*names, "piece_ids"])

    from pyspark.sql import types as T

    return slim.mapInArrow(tidy(run), T.StructType([*[slim.schema[c] for c in names], T.StructField("piece_ids", T.BinaryType())]))


def decode(encoded: DataFrame, model: str, ids: str = "piece_ids", out: str = "text") -> DataFrame:
    """Replace the ids column by the decoded text."""
    from pyspark.sql import types as T

    keep = [c for c in encoded.columns if c not in (ids, out)]
    slim = encoded.select(*keep, ids)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = codec(model, 0.0, 0, 0)
        for b in batches:
            texts = [own.decode(x) for x in b.column(len(keep)).to_pylist()]
            yield pa.RecordBatch.from_arrays([*b.columns[: len(keep)], pa.array(texts, pa.string())], names=[*keep, out])

    return slim.mapInArrow(tidy(run), T.StructType([*[slim.schema[c] for c in keep], T.StructField(out, T.StringType())]))

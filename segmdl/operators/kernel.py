"""Sequential refinement of one corpus: greedy edits, each kept only if the code gets shorter.

Code length is f(N) - A + f(K) - B, with f(x) = x log2 x, N tokens, K lexicon characters, A and B the sums of f over type and letter counts. An
edit changes a few counts, so its effect is a difference of a few terms.
"""

from __future__ import annotations

import math
from array import array

import numpy as np

_TABLE = [0.0] + [i * math.log2(i) for i in range(1, 1 << 16)]


def f(x: int) -> float:
    return _TABLE[x] if x < 65536 else x * math.log2(x)


class Kernel:
    """A corpus as one string; known breaks (sequence edges included) are cuts that stay.

    The corpus takes some bytes a character and no object: cuts are bytes, and in the local stage every character has the code of its place in its type, by which
    refused edits are told apart and passed over many at a time. Order and outcome are those of one gap after the other."""

    def __init__(self, texts: list[str], cuts: list, fixed: list, objective: str = "code", char_bits: float = 0.0, min_gain: float = 1e-9):
        lengths = np.fromiter(map(len, texts), np.int64, len(texts))
        self._begin("".join(texts), lengths, [flat(cuts)], [flat(fixed)], objective, char_bits, min_gain)

    @classmethod
    def of(cls, text: str, lengths: np.ndarray, cuts: list, fixed: list, objective: str = "code", char_bits: float = 0.0, min_gain: float = 1e-9) -> Kernel:
        """The same from the whole text and batches of (number of gaps by sequence, gaps)."""
        self = cls.__new__(cls)
        self._begin(text, lengths, cuts, fixed, objective, char_bits, min_gain)
        return self

    def _begin(self, text: str, lengths: np.ndarray, cuts: list, fixed: list, objective: str, char_bits: float, min_gain: float) -> None:
        self.text, self.size = text, len(text)
        self.edges = np.concatenate([[0], np.cumsum(lengths)]).astype(np.int64)
        self.starts = self.edges[:-1]
        self.cut, self.held = bytearray(self.size + 1), bytearray(self.size + 1)
        shut, stays = np.frombuffer(self.cut, np.uint8), np.frombuffer(self.held, np.uint8)
        shut[self.edges] = stays[self.edges] = 1
        for batches, marks in ((cuts, (shut,)), (fixed, (shut, stays))):
            first = 0
            for n, gaps in batches:
                at = np.repeat(self.starts[first : first + len(n)], n) + gaps
                first += len(n)
                for m in marks:
                    m[at] = 1
        self.objective, self.char_bits, self.min_gain = objective, char_bits, min_gain
        self.count: dict[str, int] = {}
        for w in self.tokens():
            self.count[w] = self.count.get(w, 0) + 1
        self.letter: dict[str, int] = {}
        for w in self.count:
            for c in w:
                self.letter[c] = self.letter.get(c, 0) + 1
        self.n, self.k = sum(self.count.values()), sum(self.letter.values())
        self.evaluations = 0
        self.code: np.ndarray | None = None

    def tokens(self):
        a, cut, text = 0, self.cut, self.text
        while a < self.size:
            b = cut.find(1, a + 1)
            yield text[a:b]
            a = b

    def _params(self, types: int, k: int, syms: int) -> float:
        return (types - 1) / 2 * math.log2(max(1, self.size)) + (syms - 1) / 2 * math.log2(max(1, k))

    def dl(self) -> float:
        """Recomputed from the counts."""
        text = f(self.n) - sum(map(f, self.count.values()))
        if self.objective == "constant_char":
            return text + self.k * self.char_bits
        lex = f(self.k) - sum(map(f, self.letter.values()))
        return text + lex + (self._params(len(self.count), self.k, len(self.letter)) if self.objective == "full" else 0.0)

    def delta(self, change: list[tuple[str, int]]) -> tuple[float, list]:
        """Change of the code length if counts of these (distinct) types change so; and the letters that move."""
        self.evaluations += 1
        count = self.count
        text, grown, moved, types = 0.0, 0, None, 0
        dn = 0
        for w, d in change:
            old = count.get(w, 0)
            new = old + d
            dn += d
            text -= f(new) - f(old)
            sign = (new > 0) - (old > 0)
            if sign:
                types += sign
                grown += sign * len(w)
                moved = {} if moved is None else moved
                for c in w:
                    moved[c] = moved.get(c, 0) + sign
        text += f(self.n + dn) - f(self.n)
        if moved is None:
            return text, []
        if self.objective == "constant_char":
            return text + grown * self.char_bits, list(moved.items())
        letter = self.letter
        lex = f(self.k + grown) - f(self.k)
        syms = 0
        for c, d in moved.items():
            if d:
                old = letter.get(c, 0)
                lex -= f(old + d) - f(old)
                syms += (old + d > 0) - (old > 0)
        if self.objective == "full":
            lex += self._params(len(count) + types, self.k + grown, len(letter) + syms) - self._params(len(count), self.k, len(letter))
        return text + lex, list(moved.items())

    def apply(self, change: list[tuple[str, int]], moved: list) -> None:
        for w, d in change:
            new = self.count.get(w, 0) + d
            self.n += d
            if new:
                self.count[w] = new
            else:
                self.count.pop(w, None)
        for c, d in moved:
            new = self.letter.get(c, 0) + d
            self.k += d
            if new:
                self.letter[c] = new
            else:
                self.letter.pop(c, None)

    @staticmethod
    def changes(word: str, left: str, right: str, occ: int) -> list[tuple[str, int]]:
        """occ occurrences of word become left and right; equal halves are one type twice."""
        return [(word, -occ), (left, 2 * occ)] if left == right else [(word, -occ), (left, occ), (right, occ)]

    # Gap by gap.

    def _base(self, word: str) -> int:
        """The code of the word's first character; those of the others follow it."""
        at = self.base.get(word)
        if at is None:
            at = self.base[word] = self.used
            self.used += len(word)
            if self.used > len(self.refused):
                self.refused = np.concatenate([self.refused, np.zeros(max(self.used, len(self.refused)), np.int32)])
            if self.code is not None and self.used > 1 << 16 and self.code.dtype == np.uint16:
                self.code = self.code.astype(np.int32)
        return at

    def _encode(self) -> None:
        self.base: dict[str, int] = {}
        self.used, self.era = 0, 0
        self.refused = np.zeros(1024, np.int32)  # by code of the character behind a gap: the last era in which splitting there was refused
        first = array("i", map(self._base, self.tokens()))
        at = np.flatnonzero(np.frombuffer(self.cut, np.uint8))
        self.code = np.empty(self.size, np.uint16 if self.used <= 1 << 15 else np.int32)
        for i in range(0, len(first), 1 << 16):
            bounds = at[i : i + (1 << 16) + 1]
            shift = np.frombuffer(first, np.int32)[i : i + (1 << 16)] - bounds[:-1]
            self.code[bounds[0] : bounds[-1]] = np.repeat(shift, np.diff(bounds)) + np.arange(bounds[0], bounds[-1])

    def _spell(self, at: int, word: str) -> None:
        first = self._base(word)
        self.code[at : at + len(word)] = np.arange(first, first + len(word))

    def split_pass(self, path) -> int:
        """Cuts at gaps of the path without one. What was refused stays refused until an edit changes the counts."""
        return self._walk(path, False)

    def join_pass(self, path) -> int:
        """Removes cuts at gaps of the path; known breaks stay."""
        return self._walk(path, True)

    def _walk(self, path, join: bool) -> int:
        """Few gaps at a time after an edit, then more and more: of many, only those are looked at whose edit was not refused yet."""
        if self.code is None:
            self._encode()
        cut, text, held, code = self.cut, self.text, self.held, memoryview(self.code)
        shut, stays = np.frombuffer(cut, np.uint8), np.frombuffer(held, np.uint8)
        self.era += 1
        pairs: set[int] = set()
        done, width = 0, NARROW
        for block in blocks(path):
            i, end = 0, len(block)
            while i < end:
                part = block[i : i + width]
                if width < WIDE:
                    live, todo = None, range(len(part))
                elif join:
                    live = (shut[part] == 1) & (stays[part] == 0)
                    todo = np.flatnonzero(live)
                    at = part[todo]
                    _, first = np.unique((self.code[at - 1].astype(np.int64) << 32) | self.code[at], return_index=True)
                    todo = todo[np.sort(first)].tolist()
                else:
                    live = shut[part] == 0
                    todo = np.flatnonzero(live)
                    todo = todo[self.refused[self.code[part[todo]]] != self.era].tolist()
                gaps = part.tolist() if live is None else part
                hit, before = -1, self.evaluations
                for t in todo:
                    k = int(gaps[t])
                    if join:
                        if not cut[k] or held[k]:
                            continue
                        mark = code[k - 1] << 32 | code[k]
                        known = mark in pairs
                    else:
                        if cut[k]:
                            continue
                        mark = code[k]
                        known = self.refused[mark] == self.era
                    if known:
                        self.evaluations += 1
                        continue
                    a, b = cut.rfind(1, 0, k), cut.find(1, k + 1)
                    change = self.changes(text[a:b], text[a:k], text[k:b], 1)
                    if join:
                        change = [(w, -d) for w, d in change]
                    d, moved = self.delta(change)
                    if d < -self.min_gain:
                        self.apply(change, moved)
                        hit = t
                        break
                    if join:
                        pairs.add(mark)
                    else:
                        self.refused[mark] = self.era
                if live is not None:  # those passed over count as tried, too
                    self.evaluations = before + int(np.count_nonzero(live if hit < 0 else live[: hit + 1]))
                if hit < 0:
                    i += len(part)
                    width = min(2 * width, MOST)
                    continue
                if join:
                    cut[k] = 0
                    self._spell(a, text[a:b])
                else:
                    cut[k] = 1
                    self._spell(a, text[a:k])
                    self._spell(k, text[k:b])
                code = memoryview(self.code)
                done += 1
                self.era += 1
                pairs.clear()
                i += hit + 1
                width = NARROW
        return done

    def local(self, down, up, max_rounds: int = 50) -> int:
        for turn in range(max_rounds):
            if not self.split_pass(down) + self.join_pass(up):
                return turn + 1
        return max_rounds

    # Type by type.

    def costs(self) -> list[tuple[float, str]]:
        n, k = math.log2(self.n or 1), math.log2(self.k or 1)
        bits = {c: k - math.log2(v) for c, v in self.letter.items()}
        return sorted((v * (n - math.log2(v)) + sum(bits[c] for c in w), w) for w, v in self.count.items())

    def places(self) -> dict[str, np.ndarray]:
        """Starts of each type's tokens, in order."""
        out: dict[str, array] = {}
        a = 0
        for w in self.tokens():
            if w not in out:
                out[w] = array("i")
            out[w].append(a)
            a += len(w)
        return {w: np.frombuffer(x, np.int32) for w, x in out.items()}

    @staticmethod
    def centre_out(size: int) -> list[int]:
        return sorted(range(1, size), key=lambda p: (abs(2 * p - size), p))

    def split_types(self, where: dict[str, np.ndarray]) -> int:
        """From the least to the greatest contribution: the first place from the centre at which splitting all occurrences helps."""
        done, shut = 0, np.frombuffer(self.cut, np.uint8)
        for _, w in self.costs():
            occ = self.count.get(w, 0)
            if not occ:
                continue
            for p in self.centre_out(len(w)):
                change = self.changes(w, w[:p], w[p:], occ)
                d, moved = self.delta(change)
                if d < -self.min_gain:
                    self.apply(change, moved)
                    at = where.pop(w)
                    shut[at + p] = 1
                    for x, new in ((w[:p], at), (w[p:], at + np.int32(p))):
                        where[x] = np.sort(np.concatenate([where[x], new]), kind="stable") if x in where else new
                    done += 1
                    break
        return done

    def neighbours(self, where: dict[str, np.ndarray], left: str, right: str) -> list[int]:
        """Starts of left directly followed by right with no known break between, from left to right and without overlap."""
        return self._followed(where, left, right).tolist()

    def _followed(self, where: dict[str, np.ndarray], left: str, right: str) -> np.ndarray:
        none = np.zeros(0, np.int32)
        a, b, n = where.get(left, none), where.get(right, none), np.int32(len(left))
        if not len(a) or not len(b):
            return none
        few, many, ask = (a, b, a + n) if len(a) <= len(b) else (b, a, b - n)
        at = np.minimum(np.searchsorted(many, ask), len(many) - 1)
        pairs = few[many[at] == ask] - (0 if few is a else n)
        pairs = pairs[np.frombuffer(self.held, np.uint8)[pairs + n] == 0]
        if left != right or not len(pairs):
            return pairs
        # In a run of equal tokens every second pair, from the left.
        run = np.flatnonzero(np.diff(pairs, prepend=pairs[0] - 2 * n) != n)
        return pairs[(np.arange(len(pairs)) - np.repeat(run, np.diff(run, append=len(pairs)))) % 2 == 0]

    def join_types(self, where: dict[str, np.ndarray]) -> int:
        """From the greatest to the least contribution: neighbours that make up a type already there are joined into it."""
        done, shut = 0, np.frombuffer(self.cut, np.uint8)
        for _, w in reversed(self.costs()):
            if w not in self.count:
                continue
            for p in self.centre_out(len(w)):
                left, right = w[:p], w[p:]
                if left not in self.count or right not in self.count:
                    continue
                at = self._followed(where, left, right)
                if not len(at):
                    continue
                change = [(x, -d) for x, d in self.changes(w, left, right, len(at))]
                d, moved = self.delta(change)
                if d < -self.min_gain:
                    self.apply(change, moved)
                    shut[at + p] = 0
                    for x, gone in ((left, at), (right, at + np.int32(p))):
                        stay = np.ones(len(where[x]), bool)
                        stay[np.searchsorted(where[x], gone)] = False
                        where[x] = where[x][stay]
                    where[w] = np.sort(np.concatenate([where[w], at]), kind="stable") if w in where else at
                    done += 1
                    break
        return done

    def clean_up(self, max_rounds: int = 50) -> int:
        self.code = None
        where = self.places()
        for turn in range(max_rounds):
            if not self.split_types(where) + self.join_types(where):
                return turn + 1
        return max_rounds

    def cuts_of(self, first: int = 0, last: int | None = None) -> tuple[np.ndarray, np.ndarray]:
        """Of the sequences from first to before last: number of cuts by sequence, its edges left out, and the cuts."""
        edges = self.edges[first : None if last is None else last + 1]
        at = np.flatnonzero(np.frombuffer(self.cut, np.uint8)[edges[0] : edges[-1]]) + edges[0]
        of = np.searchsorted(edges, at, side="right") - 1
        inner = at != edges[of]
        return np.bincount(of[inner], minlength=len(edges) - 1), (at[inner] - edges[of[inner]]).astype(np.int32)


def flat(rows: list) -> tuple[np.ndarray, np.ndarray]:
    """Lists as their lengths and all their elements."""
    n = np.fromiter(map(len, rows), np.int64, len(rows))
    return n, np.concatenate([np.asarray(x, np.int64) for x in rows] or [np.zeros(0, np.int64)])


#: Gaps that are looked at together: after an edit, from where on as arrays, and at most.
NARROW, WIDE, MOST = 32, 1024, 1 << 16


class Path:
    """Gaps of the whole corpus by a key that every gap has; falling: from the highest. Equal keys stand in order of place either way."""

    def __init__(self, at: np.ndarray, new: bytearray, falling: bool):
        self.at, self.new, self.falling, self.dtype = at, new, falling, at.dtype

    def blocks(self, size: int = MOST):
        if not self.falling:
            for i in range(0, len(self.at), size):
                yield self.at[i : i + size]
            return
        new, high = np.frombuffer(self.new, np.uint8), len(self.at)
        while high:
            low = max(high - size, 0)
            first = self.new.find(1, low, high)
            if first >= 0:
                key = np.cumsum(new[first:high], dtype=np.int32)
                yield self.at[first:high][np.argsort(-key, kind="stable")]
            else:  # one key fills the block
                first = self.new.rfind(1, 0, low)
                for i in range(first, high, size):
                    yield self.at[i : min(i + size, high)]
            high = first

    def tolist(self) -> list[int]:
        return [k for b in self.blocks() for k in b.tolist()]


def blocks(path):
    """A path, or a list of gaps, a block at a time."""
    if isinstance(path, Path):
        yield from path.blocks()
    else:
        path = np.asarray(path, np.int32)
        for i in range(0, len(path), MOST):
            yield path[i : i + MOST]


def paths(scores: list, starts, order: list | None = None) -> tuple[Path, Path]:
    """Gaps of the whole corpus from the highest score down, and from the lowest up; equal scores in order of place. order: other keys instead."""
    n, keys = flat(order if order is not None else scores)
    return sorted_paths([(n, *ranked(keys))], np.asarray(starts, np.int64))


def ranked(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A batch's different keys, and the rank of each key among them; in few bytes."""
    values, ranks = np.unique(keys, return_inverse=True)
    return values, ranks.astype(np.uint16 if len(values) <= 1 << 16 else np.uint32)


def sorted_paths(batches: list, starts: np.ndarray) -> tuple[Path, Path]:
    """The same from batches of (number of keys by sequence, their different values, ranks), or of (number, None, keys below 2**32); the list is emptied. Gaps are dealt by
    the leading 16 bits of their keys, and sorted by the others, if any are left."""
    values = np.unique(np.concatenate([v for _, v, _ in batches if v is not None] or [np.zeros(0, np.int64)]))
    key = lambda v, x: x if v is None else np.searchsorted(values, v).astype(np.uint32)[x]
    most = max((int(key(v, x).max()) for _, v, x in batches if len(x)), default=0)
    shift = max(0, most.bit_length() - 16)
    count = sum((np.bincount(key(v, x) >> shift, minlength=1 << 16) for _, v, x in batches), np.zeros(1 << 16, np.int64))
    ends = np.cumsum(count)
    free, size = ends - count, int(ends[-1])
    at, rest = np.empty(size, np.int32), np.empty(size if shift else 0, np.uint32)
    first = 0
    for i in range(len(batches)):
        n, v, x = batches[i]
        batches[i] = None
        keys = key(v, x)
        gaps = np.repeat(starts[first : first + len(n)] + 1 - (np.cumsum(n) - n), n) + np.arange(len(keys))
        first += len(n)
        lead = (keys >> shift).astype(np.uint16)
        o = np.argsort(lead, kind="stable")
        own = np.bincount(lead, minlength=1 << 16)
        to = np.arange(len(lead)) + np.repeat(free - (np.cumsum(own) - own), own)
        at[to] = gaps[o]
        if shift:
            rest[to] = keys[o]
        free += own
    new = bytearray(size)
    marks = np.frombuffer(new, np.uint8)
    marks[(ends - count)[count > 0]] = 1
    if shift:
        for b in np.flatnonzero(count > 1).tolist():
            own = slice(int(ends[b] - count[b]), int(ends[b]))
            o = np.argsort(rest[own], kind="stable")
            at[own], keys = at[own][o], rest[own][o]
            marks[own][1:] = keys[1:] != keys[:-1]
    return Path(at, new, True), Path(at, new, False)


def seeded(seed: int | str, seq_id: int, gap: int) -> int:
    """32 bits of an MD5: the same number in Spark, SQL and Python."""
    import hashlib

    return int(hashlib.md5(f"{seed}|{seq_id}|{gap}".encode()).hexdigest()[:8], 16)

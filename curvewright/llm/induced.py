"""External suffix sorting by induction, with common-prefix values.

The suffixes of a text are ordered from those of its leftmost smaller positions (a position whose letter is smaller
than what follows, right after one whose letter is larger). Scanning the order upward, each suffix
induces its left neighbour if that one is larger; scanning downward, if it is smaller. What is induced
waits in a queue for its first letter, and as a letter's suffixes are induced in their final order the queues
together are a priority queue by (letter, arrival). They hold suffix tuples, of position and length of the
prefix shared with the tuple before, and move to disk when they outgrow ``memory``; the text is a mapped
file beyond that size too. Shared lengths are induced with the order: one more than the least shared
length between the two suffixes that induced the pair. They are cut off at ``cap``, which is also how
deep the order is guaranteed to go.

The order of the leftmost smaller positions themselves comes from the same procedure over the stretches
between them, which names the stretches, and then from the string of these names. Its letters are too many for
queues by letter, so names are ordered by doubling: pairs of names, pairs of pairs, until ``cap`` is covered.

Batches of tuples are arrays, so the interpreter's work is for each letter and batch, not each suffix.
"""

from __future__ import annotations

import os
import tempfile

import numpy as np

TUPLE = np.dtype([("pos", "<i8"), ("lcp", "u1")])
BATCH = 1 << 18


class Spool:
    """Tuples in arrival order, on disk once ``room`` says so."""

    __slots__ = ("held", "file", "on_disk", "n")

    def __init__(self):
        self.held, self.file, self.on_disk, self.n = [], None, 0, 0

    def add(self, pos, lcp):
        chunk = np.empty(len(pos), TUPLE)
        chunk["pos"], chunk["lcp"] = pos, lcp
        self.held.append(chunk)
        self.n += len(chunk)

    def spill(self):
        if self.file is None:
            self.file = tempfile.TemporaryFile(dir=os.environ.get("SPARK_LOCAL_DIRS", "").split(",")[0] or None)
        self.file.seek(0, 2)
        for chunk in self.held:
            self.file.write(chunk.tobytes())
            self.on_disk += len(chunk)
        self.held = []

    def read(self, at, n):
        self.file.seek(at * TUPLE.itemsize)
        return np.frombuffer(self.file.read(n * TUPLE.itemsize), TUPLE)

    def forward(self):
        for at in range(0, self.on_disk, BATCH):
            yield self.read(at, min(BATCH, self.on_disk - at))
        if self.held:
            whole = np.concatenate(self.held)
            for at in range(0, len(whole), BATCH):
                yield whole[at : at + BATCH]

    def backward(self):
        """Blocks from the last to the first; each block still in its own order."""
        if self.held:
            whole = np.concatenate(self.held)
            for stop in range(len(whole), 0, -BATCH):
                yield whole[max(0, stop - BATCH) : stop]
        for stop in range(self.on_disk, 0, -BATCH):
            at = max(0, stop - BATCH)
            yield self.read(at, stop - at)


class LetterQueues:
    """A priority queue by (letter, arrival) with bounded memory."""

    def __init__(self, memory: int):
        self.spools: dict[int, Spool] = {}
        self.memory, self.used = memory, 0

    def push(self, letter: int, pos, lcp):
        spool = self.spools.get(letter)
        if spool is None:
            spool = self.spools[letter] = Spool()
        spool.add(pos, lcp)
        self.used += len(pos) * TUPLE.itemsize
        if self.used > self.memory:
            for each in self.spools.values():
                each.spill()
            self.used = 0

    def pop(self, letter: int) -> Spool | None:
        return self.spools.pop(letter, None)


class Scan:
    """One direction of induction: routes the left neighbours of scanned suffixes to their letters' queues."""

    def __init__(self, text: np.ndarray, cap: int, memory: int):
        self.text, self.cap = text, cap
        self.queues = LetterQueues(memory)
        self.least = np.full(256, cap, np.uint8)  # shared length since each letter's last tuple
        self.begun = np.zeros(256, bool)

    def over(self, pos: np.ndarray, lcp: np.ndarray, letter: int, keep) -> list[tuple]:
        """Induces from a batch of one letter; tuples of that same letter are returned, the rest queued."""
        before = self.text[pos - 1]
        ok = keep(before) & (pos > 0)
        at = np.flatnonzero(ok)
        letters = before[at]
        same = []
        low = lcp.min(initial=self.cap)
        touched = np.zeros(256, bool)
        order = np.argsort(letters, kind="stable")
        at, letters = at[order], letters[order]
        cuts = np.flatnonzero(letters[1:] != letters[:-1]) + 1
        for sel in np.split(at, cuts) if len(at) else ():
            c = int(before[sel[0]])
            parts = np.concatenate([[0], sel + 1])
            tail = parts[-1] == len(lcp)
            mins = np.minimum.reduceat(lcp, parts[:-1] if tail else parts)
            shared = mins[: len(sel)].astype(np.int16)
            shared[0] = min(shared[0], self.least[c])
            shared = np.minimum(shared + 1, self.cap).astype(np.uint8)
            if not self.begun[c]:
                shared[0], self.begun[c] = 0, True
            self.least[c] = self.cap if tail else mins[-1]
            touched[c] = True
            if c == letter:
                same.append((pos[sel] - 1, shared))
            else:
                self.queues.push(c, pos[sel] - 1, shared)
        np.minimum(self.least, low, out=self.least, where=~touched)
        return same


def shared_length(text: np.ndarray, a: int, b: int, cap: int) -> int:
    n = min(cap, len(text) - max(a, b))
    differ = np.flatnonzero(text[a : a + n] != text[b : b + n])
    return int(differ[0]) if len(differ) else n


def induce(text: np.ndarray, seeds, cap: int, memory: int, emit) -> None:
    """Orders all suffixes, from seeds in order; ``emit(pos, lcp)`` gets them from the last to the first.

    ``seeds(letter)`` gives blocks of (positions, shared lengths) that start with the letter, in order.
    ``lcp`` that ``emit`` gets is shared with the suffix that came just before, the next larger one.
    """
    n = len(text)
    up, larger = Scan(text, cap, memory), LetterQueues(memory)
    last_letter = int(text[n - 1])
    up.queues.push(last_letter, np.array([n - 1]), np.array([0], np.uint8))
    up.begun[last_letter] = True
    for letter in range(256):
        last = None
        pending = up.queues.pop(letter)
        waves = pending.forward() if pending else ()
        while True:
            same = []
            for block in waves:
                pos, lcp = block["pos"], block["lcp"].copy()
                if last is None:
                    lcp[0] = 0
                larger.push(letter, pos, lcp)
                last = int(pos[-1])
                same += up.over(pos, lcp, letter, lambda b: b >= letter)
            if not same:
                break
            again = Spool()
            for pos, lcp in same:
                again.add(pos, lcp)
            waves = again.forward()
        for pos, lcp in seeds(letter):
            lcp = lcp.copy()
            lcp[0] = 0 if last is None else shared_length(text, last, int(pos[0]), cap)
            last = int(pos[-1])
            up.over(pos, lcp, letter, lambda b: b > letter)
    down = Scan(text, cap, memory)
    for letter in range(255, -1, -1):
        last = None
        pending = down.queues.pop(letter)
        waves = pending.forward() if pending else ()
        while True:
            same = []
            for block in waves:
                pos, lcp = block["pos"], block["lcp"].copy()
                if last is None:
                    lcp[0] = 0
                last = int(pos[-1])
                emit(pos, lcp)
                same += down.over(pos, lcp, letter, lambda b: b <= letter)
            if not same:
                break
            again = Spool()
            for pos, lcp in same:
                again.add(pos, lcp)
            waves = again.forward()
        stored = larger.pop(letter)
        carry = None
        for block in stored.backward() if stored else ():
            pos = block["pos"][::-1].copy()
            lcp = np.empty(len(pos), np.uint8)
            lcp[1:] = block["lcp"][:0:-1]
            if carry is None:
                carry = 0 if last is None else shared_length(text, last, int(pos[0]), cap)
            lcp[0], carry = carry, block["lcp"][0]
            last = int(pos[-1])
            emit(pos, lcp)
            down.over(pos, lcp, letter, lambda b: b < letter)


def leftmost_smaller(text: np.ndarray) -> np.ndarray:
    """Positions whose suffix is smaller than the next one's, right after one whose suffix is larger."""
    n = len(text)
    step = np.full(n, -1, np.int8)  # nothing follows the last letter: it is larger
    step[:-1] = (text[1:] > text[:-1]).view(np.int8) - (text[1:] < text[:-1]).view(np.int8)
    kind = np.int32 if n < 1 << 31 else np.int64
    where = np.where(step != 0, np.arange(n, dtype=kind), kind(n - 1))
    decided = np.minimum.accumulate(where[::-1])[::-1]
    small = step[decided] > 0
    return np.flatnonzero(small[1:] & ~small[:-1]) + 1


def ordered_seeds(text: np.ndarray, lms: np.ndarray, cap: int, memory: int) -> np.ndarray:
    """The positions ``lms`` in suffix order, as deep as ``cap``."""
    from curvewright.llm.blocks import span_hashes

    if len(lms) < 2:
        return lms
    first = text[lms]
    by_letter = {int(c): lms[first == c] for c in np.unique(first)}

    def unordered(letter):
        found = by_letter.get(letter)
        if found is not None:
            yield found, np.zeros(len(found), np.uint8)

    rank_of = np.full(len(text) + 1, -1, np.int32 if len(text) < 1 << 31 else np.int64)
    rank_of[lms] = np.arange(len(lms))
    order: list[np.ndarray] = []

    def keep(pos, lcp):
        which = rank_of[pos]
        order.append(which[which >= 0])

    induce(text, unordered, 1, memory, keep)
    order_ = np.concatenate(order)[::-1]
    stops = np.minimum(np.concatenate([lms[1:] + 1, [len(text)]]), len(text))
    same = span_hashes_wide(text, lms, stops, span_hashes)[order_]
    # a stretch's name is the place of the first one equal to it, so names of tied ones alone need to change
    fresh = np.concatenate([[True], same[1:] != same[:-1]])
    names = np.empty(len(lms), np.int64)
    names[order_] = np.maximum.accumulate(np.where(fresh, np.arange(len(lms)), 0))
    tied = order_[~(fresh & np.concatenate([fresh[1:], [True]]))]
    covered = 1
    while len(tied) and 2 * (covered - 1) < cap:
        ahead = np.zeros(len(tied), np.int64)
        inside = tied + covered < len(names)
        ahead[inside] = names[tied[inside] + covered] + 1
        by = np.argsort(names[tied] * (len(names) + 1) + ahead)
        tied, ahead = tied[by], ahead[by]
        old = names[tied]
        first = np.concatenate([[True], old[1:] != old[:-1]])
        fresh = first.copy()
        fresh[1:] |= ahead[1:] != ahead[:-1]
        place = np.arange(len(tied))
        group = np.maximum.accumulate(np.where(first, place, 0))
        names[tied] = old + np.maximum.accumulate(np.where(fresh, place, 0)) - group
        tied = tied[~(fresh & np.concatenate([fresh[1:], [True]]))]
        covered *= 2
    return lms[np.argsort(names, kind="stable")]


def span_hashes_wide(text, starts, stops, hashes, slab: int = 1 << 20) -> np.ndarray:
    """Span hashes over slabs, so that prefix sums stay small."""
    out = np.empty(len(starts), np.uint64)
    at = 0
    while at < len(starts):
        base = int(starts[at])
        upto = max(at + 1, int(np.searchsorted(starts, base + slab)))
        stop = int(stops[at:upto].max())
        out[at:upto] = hashes(np.asarray(text[base:stop]), starts[at:upto] - base, stops[at:upto] - base)
        at = upto
    return out


def suffix_order(text: np.ndarray, cap: int, emit, memory: int = 256 << 20) -> None:
    """Suffixes of ``text`` from the largest to the smallest, with the length each shares with the one before."""
    if not 0 < cap < 256:
        raise ValueError("cap must be from 1 to 255, as shared lengths take one byte")
    if not len(text):
        return
    if len(text) > memory:
        spill = tempfile.TemporaryFile(dir=os.environ.get("SPARK_LOCAL_DIRS", "").split(",")[0] or None)
        spill.write(text.tobytes())
        spill.flush()
        text = np.memmap(spill, np.uint8, "r", shape=(len(text),))
    lms = ordered_seeds(text, leftmost_smaller(text), cap, memory)
    first = text[lms]
    edges = np.searchsorted(first, np.arange(257)) if len(lms) else np.zeros(257, int)

    def seeds(letter):
        for at in range(int(edges[letter]), int(edges[letter + 1]), BATCH // 4):
            pos = lms[at : min(at + BATCH // 4, int(edges[letter + 1]))]
            lcp = np.zeros(len(pos), np.uint8)
            prior = np.concatenate([[lms[at - 1] if at else pos[0]], pos[:-1]])
            lcp[:] = window_shared(text, prior, pos, cap)
            yield pos, lcp

    induce(text, seeds, cap, memory, emit)


def eights(text: np.ndarray) -> np.ndarray:
    """The eight bytes from each position on as one number, lowest byte first; ``text`` has seven more bytes than positions."""
    return np.ndarray((max(0, len(text) - 7),), "<u8", text, strides=(1,))


def window_shared(text: np.ndarray, a: np.ndarray, b: np.ndarray, cap: int) -> np.ndarray:
    """Shared lengths of many pairs of suffixes, up to ``cap``; pairs drop out at their first difference."""
    n = len(text)
    shared = np.zeros(len(a), np.uint8)
    # the end of a text is no letter: a pair that reaches it is compared byte by byte
    live = np.flatnonzero(np.maximum(a, b) + cap + 8 <= n)
    rest = np.flatnonzero(np.maximum(a, b) + cap + 8 > n)
    words = eights(text)
    for d in range(0, cap, 8):
        differ = words[a[live] + d] ^ words[b[live] + d]
        unlike = differ != 0
        low = differ[unlike]
        low &= ~low + np.uint64(1)
        shared[live[unlike]] = d + (np.bitwise_count(low - np.uint64(1)) >> 3)
        live = live[~unlike]
        if not len(live):
            break
    shared[live] = cap
    for d in range(cap if len(rest) else 0):
        x, y = a[rest] + d, b[rest] + d
        inside = (x < n) & (y < n)
        rest, x, y = rest[inside], x[inside], y[inside]
        rest = rest[text[x] == text[y]]
        if not len(rest):
            break
        shared[rest] = d + 1
    return np.minimum(shared, cap)

"""Suffix sorting by external induced sorting, with common prefixes.

Suffixes of a text are of type L or S by whether they are larger or smaller than
their successor.  The leftmost S suffixes are sorted first: the order of their
parts (from one to the next) is induced, equal parts get equal names, and the
string of names, at most half as long, is sorted by recursion or, once it fits
into memory, by doubling.  From them all L suffixes are induced in ascending and
all S suffixes in descending order of first letter.

The priority queue of each scan is a monotone one, keyed by first letter: runs of
(position, common prefix with the entry before) for every letter, written to a file
in the task's temporary folder beyond a bound of memory and read back when their
letter's turn comes.  Two neighbours in a letter's run were dealt out by two scanned
suffixes; they share one letter more than the least common prefix scanned since, which
is kept as a short stack of suffix minima.  Everything longer than the bound (types,
sorted suffixes, names) lies in files too, and is worked on in blocks of at most the
bound, by array operations, so that no suffix is touched in Python.
"""

from __future__ import annotations

import tempfile

import numpy as np

#: Entries that are held in memory at a time: of a queue, a block, or a string that is sorted by doubling.
MEMORY = 1 << 22
#: Suffixes scanned at a time.
BATCH = 1 << 17


def room(n: int, kind: np.dtype, memory: int) -> np.ndarray:
    """An array of n elements, in a temporary file if there are more than ``memory``."""
    if n <= memory:
        return np.empty(n, kind)
    with tempfile.TemporaryFile() as f:  # the mapping keeps the space until it is let go
        f.truncate(n * np.dtype(kind).itemsize)
        return np.memmap(f, kind, "r+", shape=(n,))


class RunQueue:
    """A monotone priority queue of (position, common prefix): runs by letter, first in, first out, spilled to disk."""

    def __init__(self, kind: np.dtype, memory: int = MEMORY):
        self.runs: dict[int, list] = {}
        self.kind, self.held, self.memory, self.file, self.spilled = kind, 0, memory, None, 0

    def deal(self, letters: np.ndarray, values: np.ndarray) -> None:
        """Appends columns of ``values`` (2 rows) to the runs of their letters, which come in order."""
        cuts = np.flatnonzero(letters[1:] != letters[:-1]) + 1
        starts = [0, *cuts.tolist()]
        for i, j, k in zip(starts, [*starts[1:], len(letters)], letters[starts].tolist() if len(letters) else [], strict=False):
            self.runs.setdefault(k, []).append(values[:, i:j])
        self.held += len(letters)
        if self.held > self.memory:
            self.spill()

    def spill(self) -> None:
        """Writes every letter's runs, which become one run of the file."""
        if self.file is None:
            self.file = tempfile.TemporaryFile()
        for runs in self.runs.values():
            first = next((i for i, v in enumerate(runs) if isinstance(v, np.ndarray)), len(runs))
            if first == len(runs):
                continue
            whole = np.concatenate(runs[first:], 1)
            self.file.seek(0, 2)
            runs[first:] = [(self.file.tell(), whole.shape[1])]
            self.file.write(whole.T.tobytes())
            self.spilled += whole.shape[1]
        self.held = 0

    def take(self, letter: int, most: int) -> np.ndarray:
        """Up to about ``most`` first entries of a letter, which leave the queue."""
        runs, out, n, used = self.runs.get(letter, []), [], 0, 0
        while used < len(runs) and n < most:
            v = runs[used]
            if isinstance(v, tuple):
                start, size = v
                some = min(size, most - n)
                self.file.seek(start)
                width = 2 * self.kind.itemsize
                out.append(np.frombuffer(self.file.read(some * width), self.kind).reshape(-1, 2).T)
                n += some
                if some < size:
                    runs[used] = (start + some * width, size - some)
                    break
            elif n and n + v.shape[1] > most:
                break
            else:
                self.held -= v.shape[1]
                out.append(v)
                n += v.shape[1]
            used += 1
        del runs[:used]
        return np.concatenate(out, 1) if len(out) > 1 else out[0] if out else np.zeros((2, 0), self.kind)

    def close(self) -> None:
        if self.file is not None:
            self.file.close()


def range_least(values: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    """The least of values[lo : hi + 1] for each range, from minima of windows of doubling width."""
    out = values[hi]
    level = np.frexp((hi - lo + 1).astype(np.float64))[1] - 1
    wide, width = values, 1
    for t in range(1, int(level.max(initial=0)) + 1):
        wide = np.minimum(wide[:-width], wide[width:])
        width *= 2
        here = np.flatnonzero(level == t)
        out[here] = np.minimum(wide[lo[here]], wide[hi[here] - width + 1])
    return out


class Scan:
    """One scan of induction: predecessors of scanned suffixes are dealt out, with their common prefixes up to ``depth``."""

    def __init__(self, text: np.ndarray, letters: int, depth: int, kind: np.dtype, memory: int):
        self.text, self.depth, self.queue, self.kind = text, depth, RunQueue(kind, memory), kind
        self.seen, self.last = 0, np.full(letters, -1, np.int64)  # suffixes scanned; by letter, the one that dealt to it last
        self.place, self.least = np.zeros(0, np.int64), np.zeros(0, kind)  # from each place on, the least common prefix

    def over(self, now: np.ndarray, common: np.ndarray, lo: int, hi: int) -> None:
        """Scans suffixes with their common prefixes with the one scanned before; letters outside lo..hi get nothing."""
        if not len(now):
            return
        letter = self.text[now - 1]
        at = np.flatnonzero((now > 0) & (letter >= lo) & (letter <= hi))
        if len(at):
            letter = letter[at]
            order = np.argsort(letter, kind="stable")
            letter, j = letter[order], at[order]
            new = np.append(True, letter[1:] != letter[:-1])
            out = np.empty(len(j), self.kind)
            again = np.flatnonzero(~new)
            out[again] = range_least(common, j[again - 1] + 1, j[again])
            first = np.flatnonzero(new)
            names = letter[first].astype(np.int64)
            last = self.last[names]
            held = np.append(self.least, self.depth)[np.searchsorted(self.place, last, "right")]
            out[first] = np.where(last < 0, -1, np.minimum(np.minimum.accumulate(common)[j[first]], held))
            self.queue.deal(letter, np.stack([now[j] - 1, np.minimum(out + 1, self.depth)]).astype(self.kind, copy=False))
            self.last[names] = self.seen + j[np.append(first[1:], len(j)) - 1]
        ahead = np.minimum.accumulate(common[::-1])[::-1]
        ends = np.flatnonzero(np.append(ahead[1:] != ahead[:-1], True))
        keep = self.least < ahead[0]
        self.place = np.concatenate([self.place[keep], self.seen + ends])
        self.least = np.concatenate([self.least[keep], ahead[ends]])
        self.seen += len(now)


class Sorted:
    """Suffixes of one type in the order of a scan, with their common prefixes; ``of``: where each letter's lie."""

    def __init__(self, n: int, kind: np.dtype, memory: int):
        self.at, self.common, self.n, self.of = room(n, kind, memory), room(n, kind, memory), 0, {}

    def add(self, now: np.ndarray) -> None:
        m = now.shape[1]
        self.at[self.n : self.n + m], self.common[self.n : self.n + m] = now
        self.n += m


def types_of(text: np.ndarray, memory: int) -> np.ndarray:
    """True for S suffixes; the last one is S."""
    n = len(text)
    out = room(n, np.dtype(bool), memory)
    out[n - 1] = True
    for hi in range(n - 1, 0, -memory):
        lo = max(hi - memory, 0)
        some = np.asarray(text[lo : hi + 1])
        here, after = some[:-1], some[1:]
        m = hi - lo
        where = np.where(here != after, np.arange(m), m)
        nxt = np.minimum.accumulate(where[::-1])[::-1]  # the next place where the letter changes
        out[lo:hi] = np.append(here < after, out[hi])[nxt]
    return out


def run_length(text: np.ndarray, at: int, depth: int) -> int:
    some = text[at : at + depth]
    other = np.flatnonzero(some != some[0])
    return int(other[0]) if len(other) else len(some)


def seam(text: np.ndarray, large: int, small: int, depth: int) -> int:
    """Common prefix of an L and an S suffix of one letter: the shorter one's run of that letter."""
    return min(run_length(text, large, depth), run_length(text, small, depth))


def induce(text: np.ndarray, letters: np.ndarray, n_large: int, seeds: np.ndarray, common: np.ndarray, whole: bool, depth: int, memory: int) -> tuple[Sorted, Sorted]:
    """All L suffixes ascending and all S suffixes descending, from the seeds' order.

    ``whole``: the seeds are in full order, ``common`` with the seed before; else they
    are in order of first letter and stand for that letter only.
    """
    kind, batch = seeds.dtype, min(BATCH, memory)
    top = int(letters[-1])
    large, small = Sorted(n_large, kind, memory), Sorted(len(text) - n_large, kind, memory)
    scan, done = Scan(text, top + 1, depth, kind, memory), 0
    for c in letters.tolist():
        begin = large.n
        while (now := scan.queue.take(c, batch)).shape[1]:
            large.add(now)
            scan.over(now[0], now[1], c, top)
        large.of[c] = begin, large.n
        first = True
        while done < len(seeds):
            some = np.asarray(seeds[done : done + batch])
            m = int(np.searchsorted(text[some], c, "right"))
            if not m:
                break
            shared = np.array(common[done : done + m], kind)
            if first:
                shared[0] = 0 if large.n == begin else seam(text, large.at[large.n - 1], some[0], depth) if whole else 1
            scan.over(some[:m], shared, 0, top)
            first, done = False, done + m
            if m < len(some):
                break
    scan.queue.close()
    scan = Scan(text, top + 1, depth, kind, memory)
    for c in letters.tolist()[::-1]:
        begin = small.n
        while (now := scan.queue.take(c, batch)).shape[1]:
            small.add(now)
            scan.over(now[0], now[1], 0, c)
        lo, hi = large.of[c]
        for b in range(hi, lo, -batch):
            a = max(b - batch, lo)
            shared = np.array(large.common[a + 1 : b + 1], kind)
            if b == hi:
                shared = np.append(shared[: b - a - 1], kind.type(seam(text, large.at[hi - 1], small.at[small.n - 1], depth) if small.n > begin else 0))
            scan.over(np.asarray(large.at[a:b])[::-1], shared[::-1], 0, c - 1)
        if c == 0:  # the last suffix is nobody's predecessor
            small.add(np.array([[len(text) - 1], [0]], kind))
        small.of[c] = begin, small.n
    scan.queue.close()
    return large, small


def laid_out(text: np.ndarray, large: Sorted, small: Sorted, depth: int, memory: int) -> tuple[np.ndarray, np.ndarray]:
    """Both types as one suffix array with the common prefixes of neighbours."""
    n, kind = len(text), large.at.dtype
    sa, common = room(n, kind, memory), room(n, kind, memory)
    at = 0
    for c in sorted(large.of):
        lo, hi = large.of[c]
        for a in range(lo, hi, memory):
            b = min(a + memory, hi)
            sa[at : at + b - a], common[at : at + b - a] = large.at[a:b], large.common[a:b]
            at += b - a
        lo_s, hi_s = small.of[c]
        start = at
        for b in range(hi_s, lo_s, -memory):
            a = max(b - memory, lo_s)
            sa[at : at + b - a] = small.at[a:b][::-1]
            m = min(b + 1, hi_s) - (a + 1)
            common[at + b - a - m : at + b - a] = small.common[a + 1 : a + 1 + m][::-1]
            at += b - a
        if hi_s > lo_s:
            common[start] = seam(text, large.at[hi - 1], sa[start], depth) if hi > lo else 0
    return sa, common


def by_doubling(names: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray]:
    """Order of the suffixes of a string in memory, exact to ``depth`` names, and the names that neighbours share.

    A suffix's rank is the first place of those that equal it so far; only suffixes with an equal one are sorted further.
    """
    n, k = len(names), 1
    order = np.argsort(names, kind="stable").astype(np.int32)  # a string in memory has fewer than 2^31 names
    slots, sorted_names = np.arange(n, dtype=np.int32), np.asarray(names)[order]
    new = np.append(True, sorted_names[1:] != sorted_names[:-1])
    rank = np.empty(n, np.int32)
    rank[order] = slots[new][np.cumsum(new) - 1]
    levels = [rank]
    slots = slots[~(new & np.append(new[1:], True))]
    del sorted_names
    while k <= depth and len(slots):
        who = order[slots]
        key = rank[who] * np.int64(n + 1)
        after = np.flatnonzero(who < n - k)
        key[after] += rank[who[after] + k] + 1
        by = np.argsort(key)
        key, who = key[by], who[by]
        order[slots] = who
        new = np.append(True, key[1:] != key[:-1])
        rank = rank.copy()
        rank[who] = slots[new][np.cumsum(new) - 1]
        levels.append(rank)
        slots = slots[~(new & np.append(new[1:], True))]
        k *= 2
        del key, by, who, after
    if len(slots):  # equal to the depth: by place
        who = order[slots]
        order[slots] = who[np.argsort(rank[who] * np.int64(n) + who)]
    shared = np.zeros(n, np.int32)
    i, j = order[1:], order[:-1]
    for t in range(len(levels) - 1, -1, -1):
        so_far = shared[1:]
        here = np.flatnonzero(np.maximum(i, j) + so_far < n)
        same = levels[t][i[here] + so_far[here]] == levels[t][j[here] + so_far[here]]
        shared[1 + here[same]] += 1 << t
    return order, shared


def shared_letters(text: np.ndarray, i: np.ndarray, j: np.ndarray, depth: int) -> np.ndarray:
    """Common prefixes of pairs of suffixes, letter by letter: for pairs that differ soon."""
    out = np.zeros(len(i), np.int64)
    live = np.arange(len(i))
    for t in range(depth):
        live = live[(np.maximum(i[live], j[live]) + t) < len(text)]
        live = live[text[i[live] + t] == text[j[live] + t]]
        if not len(live):
            break
        out[live] += 1
    return out


def suffix_array(text: np.ndarray, depth: int, memory: int = MEMORY) -> tuple[np.ndarray, np.ndarray]:
    """Positions in the order of their suffixes, exact to ``depth`` letters, and common prefixes with the suffix before, up to ``depth``.

    ``text``: unsigned integers (in memory or a file); its last one is 0 and occurs nowhere else.
    """
    n = len(text)
    kind = np.dtype(np.int32 if n < 2**31 else np.int64)
    if n == 1:
        return np.zeros(1, kind), np.zeros(1, kind)
    s_type = types_of(text, memory)
    present = np.zeros(1, np.int64)
    n_small = 0
    for a in range(0, n, memory):
        some = np.bincount(text[a : a + memory])
        present = np.pad(present, (0, max(0, len(some) - len(present))))
        present[: len(some)] += some
        n_small += int(np.count_nonzero(s_type[a : a + memory]))
    letters = np.flatnonzero(present)

    def leftmost(at: np.ndarray) -> np.ndarray:
        return s_type[at] & ~s_type[at - 1] & (at > 0)

    blocks, count = [], 0
    for a in range(0, n, memory):
        b = min(a + memory, n)
        here = np.flatnonzero(s_type[a:b] & np.append(False if a == 0 else not s_type[a - 1], ~s_type[a : b - 1])) + a
        blocks.append((count, here.astype(kind)))
        count += len(here)
    lms = room(count, kind, memory)
    while blocks:
        start, here = blocks.pop()
        lms[start : start + len(here)] = here
    shared = np.ones(count, kind)
    if count > 1:
        # By first letter: a stable distribution.
        order = np.argsort(text[lms], kind="stable")
        large, small = induce(text, letters, n - n_small, np.asarray(lms)[order], shared, False, depth, memory)
        sa, common = laid_out(text, large, small, depth, memory)
        del large, small
        sorted_lms, least = room(count, kind, memory), room(count, kind, memory)
        found, carry = 0, depth
        for a in range(0, n, memory):
            some, c = np.asarray(sa[a : a + memory]), np.asarray(common[a : a + memory])
            at = np.flatnonzero(leftmost(some))
            if len(at):
                low = least_between(c, at)
                low[0] = min(low[0], carry)
                sorted_lms[found : found + len(at)], least[found : found + len(at)] = some[at], low
                found += len(at)
                carry = int(c[at[-1] + 1 :].min(initial=depth))
            else:
                carry = min(carry, int(c.min(initial=depth)))
        del sa, common
        nth = room(n, kind, memory) if n > memory else np.empty(n, kind)
        nth[lms] = np.arange(count, dtype=kind)
        i = nth[sorted_lms]
        size = np.append(lms[1:], n - 1) - lms + 1  # a part reaches to the next one's first letter
        size[-1] = 1
        same = np.append(False, (least[1:] >= size[i[1:]]) & (size[i[1:]] == size[i[:-1]]))
        names = room(count, kind, memory)
        names[i] = np.cumsum(~same) - 1
        del nth, sorted_lms, least
        if count <= memory:
            order, k = by_doubling(names, depth // 2 + 1)
        else:
            order, k = suffix_array(names, depth // 2 + 1, memory)
        lms = np.asarray(lms)
        shared = np.zeros(count, kind)
        i, j, k = np.asarray(order[1:]), np.asarray(order[:-1]), np.asarray(k[1:])
        p, q = lms[np.minimum(i + k, count - 1)], lms[np.minimum(j + k, count - 1)]
        known = (p - lms[i]).astype(np.int64)
        part = np.flatnonzero(known < depth)
        known[part] += shared_letters(text, p[part], q[part], depth)
        shared[1:] = np.minimum(known, depth)
        lms = lms[order]
    large, small = induce(text, letters, n - n_small, lms, shared, True, depth, memory)
    return laid_out(text, large, small, depth, memory)


def least_between(values: np.ndarray, at: np.ndarray) -> np.ndarray:
    """For each of the ascending places, the least value after the place before it (or from the start) up to it."""
    return np.minimum.reduceat(values[: at[-1] + 1], np.append(0, at[:-1] + 1))

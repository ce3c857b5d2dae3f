"""Induced sorting of suffixes, with common-prefix values, on disk-backed arrays and queues.

Suffix tuples (position, common prefix with the tuple inserted before it) wait in priority queues: a queue for each
first character, ordered by insertion, its blocks on disk once the queues together exceed their memory.  Taking tuples in
order and inserting their predecessors sorts, from the sorted LMS suffixes, first all L suffixes upward and then all S
suffixes downward; the L suffixes wait in queues of their own for the second pass.  The LMS suffixes themselves come from
the same induction over their unsorted substrings, whose names form a shorter string that is sorted by recursion; a short
string, or one of more different names than a sweep over them would pay for, is the base, sorted by doubled ranks, on disk too.

A predecessor's common prefix with the one inserted before it is one more than the least value passed since.  Values are
cut at CAP, so what has been passed comes down to at most CAP + 1 candidates, and a range minimum needs those and the
current block; suffixes that agree that far may stand in any order.

Memory: `budget` tuples in queues, blocks of BLOCK tuples, and arrays of up to `budget` entries; longer ones (text, types,
runs, LMS places, names, ranks) are memory-mapped files in the task's folder.
"""

from __future__ import annotations

import os
import tempfile
import uuid

import numpy as np

CAP = 200
BASE_LENGTH, WIDE = 2000, 2048
BLOCK = 1 << 18


class Folder:
    """Where a task keeps what exceeds its memory."""

    def __init__(self, path: str, budget: int):
        self.path, self.budget = path, budget

    def array(self, n: int, dtype) -> np.ndarray:
        """Zeros; a memory-mapped file beyond the budget."""
        if n <= self.budget:
            return np.zeros(n, dtype)
        return np.memmap(os.path.join(self.path, uuid.uuid4().hex), dtype, "w+", shape=(n,))

    def queues(self, size: int) -> DiskQueues:
        return DiskQueues(size, self.path, self.budget)


class DiskQueues:
    """Queues of (position, common prefix) by character.  Beyond `budget` tuples in memory, the longest queue goes to its file."""

    def __init__(self, size: int, folder: str, budget: int):
        self.held: list[list[np.ndarray]] = [[] for _ in range(size)]
        self.counts = np.zeros(size, np.int64)
        self.name, self.budget, self.spilled = os.path.join(folder, uuid.uuid4().hex), budget, 0
        self.on_disk: dict[int, list[int]] = {}  # character: (first unread, all) tuples in its file
        self.total = 0

    def put(self, char: int, tuples: np.ndarray) -> None:
        self.held[char].append(tuples.copy())  # a view would hold its whole block
        self.counts[char] += len(tuples)
        self.total += len(tuples)
        while self.total > self.budget:
            self._spill(int(self.counts.argmax()))

    def _spill(self, char: int) -> None:
        n = int(self.counts[char])
        with open(f"{self.name}-{char}", "ab") as f:
            for part in self.held[char]:
                f.write(np.ascontiguousarray(part).tobytes())
        span = self.on_disk.setdefault(char, [0, 0])
        span[1] += n
        self.spilled += n
        self.held[char], self.counts[char] = [], 0
        self.total -= n

    def _read(self, char: int, first: int, n: int) -> np.ndarray:
        return np.fromfile(f"{self.name}-{char}", np.int64, 2 * n, offset=16 * first).reshape(-1, 2)

    def take(self, char: int) -> np.ndarray:
        """The next tuples of a queue in order, at most BLOCK from its file; they leave it.  Empty when there are none."""
        if span := self.on_disk.get(char):
            n = min(BLOCK, span[1] - span[0])
            found = self._read(char, span[0], n)
            span[0] += n
            if span[0] == span[1]:
                os.remove(f"{self.name}-{char}")
                del self.on_disk[char]
            return found
        parts = self.held[char]
        self.held[char] = []
        self.total -= int(self.counts[char])
        self.counts[char] = 0
        return np.concatenate(parts) if parts else np.empty((0, 2), np.int64)

    def blocks_back(self, char: int):
        """The tuples of a queue from the last to the first, block by block; they stay until `drop`."""
        for part in reversed(self.held[char]):
            yield part[::-1]
        if span := self.on_disk.get(char):
            for stop in range(span[1], span[0], -BLOCK):
                first = max(span[0], stop - BLOCK)
                yield self._read(char, first, stop - first)[::-1]

    def drop(self, char: int) -> None:
        self.total -= int(self.counts[char])
        self.held[char], self.counts[char] = [], 0
        if self.on_disk.pop(char, None):
            os.remove(f"{self.name}-{char}")


class Passed:
    """Range minima over values that have been passed, back to any time: of earlier blocks only what can still be a minimum is kept."""

    def __init__(self):
        self.n, self.start = 0, 0
        self.times, self.values = np.empty(0, np.int64), np.empty(0, np.uint8)
        self.levels = [np.empty(0, np.uint8)]

    def block(self, values: np.ndarray) -> int:
        """The time of the first of these values; they become the current block."""
        old = self.levels[0]
        if len(old):
            behind = np.minimum.accumulate(old[::-1])[::-1]
            kept = np.flatnonzero(np.append(old[:-1] < behind[1:], True))
            still = self.values < behind[0]
            self.times = np.concatenate((self.times[still], kept + self.start))
            self.values = np.concatenate((self.values[still], old[kept]))
        self.start, self.n = self.n, self.n + len(values)
        self.levels, k = [values], 1
        while (1 << k) <= len(values):
            below, half = self.levels[-1], 1 << (k - 1)
            self.levels.append(np.minimum(below[:-half], below[half:]))
            k += 1
        return self.start

    def least(self, after: np.ndarray, upto: np.ndarray) -> np.ndarray:
        """Least value at times after+1 .. upto, where upto lies in the current block."""
        low, high = np.maximum(after + 1, self.start) - self.start, upto - self.start
        k = np.frexp((high - low + 1).astype(np.float64))[1] - 1
        out = np.empty(len(after), np.uint8)
        for level in np.unique(k):
            at = np.flatnonzero(k == level)
            table = self.levels[level]
            out[at] = np.minimum(table[low[at]], table[high[at] + 1 - (1 << int(level))])
        early = np.flatnonzero(after + 1 < self.start)
        if len(early):
            out[early] = np.minimum(out[early], self.values[np.searchsorted(self.times, after[early], side="right")])
        return out


class Sorter:
    """Suffixes of one text of small non-negative integers whose last is the only 0."""

    def __init__(self, text: np.ndarray, folder: Folder):
        self.text, self.n, self.folder = text, len(text), folder
        self.size = int(text.max()) + 1
        self.s_type, self.run = folder.array(self.n, bool), folder.array(self.n, np.uint8)
        for stop in range(self.n, 0, -BLOCK):
            self._types(max(0, stop - BLOCK), stop)
        starts = lambda a: np.flatnonzero(self.s_type[a + 1 : a + BLOCK + 1] & ~self.s_type[a : min(a + BLOCK, self.n - 1)]) + a + 1
        count = sum(len(starts(a)) for a in range(0, self.n, BLOCK))
        self.lms, at = folder.array(count, np.int64), 0
        for a in range(0, self.n, BLOCK):
            found = starts(a)
            self.lms[at : at + len(found)] = found
            at += len(found)

    def _types(self, a: int, stop: int) -> None:
        """Types and runs of a block; what follows it is done."""
        seg = np.asarray(self.text[a:stop])
        change = np.flatnonzero(seg[1:] != seg[:-1])
        ends = np.append(change, len(seg) - 1)  # last place of each run of equal characters
        lengths = np.diff(ends, prepend=-1)
        if stop == self.n:
            last, more = True, 0
        elif seg[-1] == self.text[stop]:
            last, more = bool(self.s_type[stop]), int(self.run[stop])
        else:
            last, more = bool(seg[-1] < self.text[stop]), 0
        self.s_type[a:stop] = np.repeat(np.append(seg[change] < seg[change + 1], last), lengths)
        run = np.repeat(ends, lengths) - np.arange(len(seg)) + 1
        run[len(seg) - lengths[-1] :] += more
        self.run[a:stop] = np.minimum(run, CAP)

    def _pass(self, seeds, up: bool, with_lcp: bool):
        """Take characters in order; yields (char, tuples) of what was induced, block by block, in the order taken.

        seeds(char): blocks of the (position, lcp) tuples, in order, that follow the induced ones.
        """
        text, queues = self.text, self.folder.queues(self.size)
        passed = Passed() if with_lcp else None
        last = np.full(self.size, -1, np.int64)

        def induce(batch: np.ndarray) -> None:
            """Insert the predecessors of a block that has been taken."""
            place = passed.block(batch[:, 1].astype(np.uint8)) if with_lcp else 0
            source = np.flatnonzero(batch[:, 0] > 0)
            before = batch[source, 0] - 1
            good = ~self.s_type[before] if up else self.s_type[before]
            source, before = source[good], before[good]
            chars = text[before].astype(np.int64)
            if not len(before):
                return
            order = np.argsort(chars.astype(np.uint16) if self.size < 65536 else chars, kind="stable")
            source, before, chars = source[order] + place, before[order], chars[order]
            cuts = np.flatnonzero(np.diff(chars, prepend=-1))
            tuples = np.zeros((len(before), 2), np.int64)
            tuples[:, 0] = before
            stops = np.append(cuts[1:], len(chars))
            if with_lcp:
                ahead = np.empty_like(source)
                ahead[1:] = source[:-1]
                ahead[cuts] = last[chars[cuts]]
                known = ahead >= 0
                tuples[known, 1] = np.minimum(CAP, 1 + passed.least(ahead[known], source[known]).astype(np.int64))
                last[chars[cuts]] = source[stops - 1]
            for a, b, c in zip(cuts.tolist(), stops.tolist(), chars[cuts].tolist()):
                queues.put(c, tuples[a:b])

        for char in range(self.size) if up else range(self.size - 1, -1, -1):
            final = None
            while len(batch := queues.take(char)):
                for at in range(0, len(batch), BLOCK):
                    some = batch[at : at + BLOCK]
                    yield char, some
                    induce(some)
                final = int(batch[-1, 0])
            for seed in seeds(char):
                if with_lcp and final != -1:
                    seed = seed.copy()
                    seed[0, 1] = min(int(self.run[seed[0, 0]]), int(self.run[final])) if final is not None else 0
                final = -1  # only the first block follows an induced tuple
                for at in range(0, len(seed), BLOCK):
                    induce(seed[at : at + BLOCK])

    def induced(self, lms: np.ndarray, lcps: np.ndarray | None = None):
        """(char, positions, lcps) blocks by character from the last down, in falling order, from LMS suffixes in order.

        An lcp is with the entry before, of the same character; 0 at the first.
        """
        with_lcp = lcps is not None
        waiting, larger = self.folder.queues(self.size), self.folder.queues(self.size)
        for at in range(0, len(lms), BLOCK):
            some = np.asarray(lms[at : at + BLOCK])
            tuples = np.zeros((len(some), 2), np.int64)
            tuples[:, 0] = some
            if with_lcp:
                tuples[:, 1] = lcps[at : at + BLOCK]
            chars = self.text[some].astype(np.int64)
            order = np.argsort(chars, kind="stable")
            cuts = np.flatnonzero(np.diff(chars[order], prepend=-1))
            for a, b in zip(cuts.tolist(), [*cuts[1:].tolist(), len(order)]):
                waiting.put(int(chars[order[a]]), tuples[order[a:b]])

        def upward(char: int):
            while len(block := waiting.take(char)):
                yield block

        for char, block in self._pass(upward, True, with_lcp):
            larger.put(char, block)

        def downward(char: int):
            """The L suffixes of a character from the largest down, each with its common prefix with the one above it."""
            above = None  # lcp of the entry just given, which belongs to the pair it makes with the next
            for block in larger.blocks_back(char):
                out = block.copy()
                out[1:, 1] = block[:-1, 1]
                out[0, 1] = 0 if above is None else above
                above = int(block[-1, 1])
                yield out

        final: list = [None, None]  # (char, position) of the last entry given

        for char, block in self._with_larger(downward, larger, with_lcp, final):
            yield char, block[:, 0], block[:, 1]
        for queues in (waiting, larger):
            for c in list(queues.on_disk):
                queues.drop(c)

    def _with_larger(self, downward, larger, with_lcp: bool, final: list):
        """The downward pass: a character's S suffixes as induced, then its L suffixes."""
        done = self.size
        for char, block in self._pass(downward, False, with_lcp):
            for c in range(done - 1, char, -1):
                yield from self._rest(c, downward, larger, final)
            done = char + 1
            yield char, self._first(char, block, final)
        for c in range(done - 1, -1, -1):
            yield from self._rest(c, downward, larger, final)

    def _first(self, char: int, block: np.ndarray, final: list) -> np.ndarray:
        """The block with lcp 0 where a character begins."""
        if final[0] != char:
            block = block.copy()
            block[0, 1] = 0
        final[:] = [char, int(block[-1, 0])]
        return block

    def _rest(self, char: int, downward, larger, final: list):
        """A character's L suffixes, after its S suffixes; the end mark has no successor to induce it."""
        if char == 0:
            yield 0, self._first(0, np.array([[self.n - 1, 0]]), final)
            return
        fresh = True
        for block in downward(char):
            if fresh and final[0] == char:
                block[0, 1] = min(int(self.run[block[0, 0]]), int(self.run[final[1]]))
            fresh = False
            yield char, self._first(char, block, final)
        larger.drop(char)

    def sorted_lms(self) -> np.ndarray:
        """The LMS suffixes in order (of their first CAP characters)."""
        lms, m = self.lms, len(self.lms)
        if m < 2:
            return lms
        is_lms = self.folder.array(self.n, bool)
        for at in range(0, m, BLOCK):
            is_lms[lms[at : at + BLOCK]] = True
        falling, at = self.folder.array(m, np.int64), 0
        for _, p, _ in self.induced(lms):
            p = p[is_lms[p]]
            falling[at : at + len(p)] = p
            at += len(p)
        names, name = self.folder.array(m, np.int64), -1
        for stop in range(m, 0, -BLOCK):  # upward in blocks, each with the entry before its first
            a = max(0, stop - BLOCK)
            some = np.asarray(falling[a : min(m, stop + 1)])[::-1]
            index = np.searchsorted(lms, some)
            width = np.where(index + 1 < m, lms[np.minimum(index + 1, m - 1)] - some, 1) + 1  # to the next LMS place, both ends included
            fresh = ~self._same_as_before(some, width)
            if stop < m:
                fresh, index = fresh[1:], index[1:]
            own = name + np.cumsum(fresh)
            names[index] = own
            name = int(own[-1])
        names[m - 1] = 0
        order, out = order_of_names(names, self.folder), self.folder.array(m, np.int64)
        for at in range(0, m, BLOCK):
            out[at : at + BLOCK] = lms[order[at : at + BLOCK]]
        return out

    def _same_as_before(self, at: np.ndarray, width: np.ndarray) -> np.ndarray:
        """Whether a substring equals the one before it."""
        same = np.zeros(len(at), bool)
        left = np.flatnonzero(width[1:] == width[:-1]) + 1
        step = 0
        while len(left):
            open_ = step < width[left]
            same[left[~open_]] = True
            left = left[open_]
            left = left[self.text[at[left] + step] == self.text[at[left - 1] + step]]
            step += 1
        return same

    def common_prefixes(self, at: np.ndarray) -> np.ndarray:
        """Common prefix of each suffix with the one before it, cut at CAP; seven characters below 512 to a comparison."""
        if self.size > 512:
            raise ValueError("only texts of bytes carry common prefixes")
        words = self.folder.array(self.n, np.uint64)
        for a in range(0, self.n, BLOCK):
            seg = np.asarray(self.text[a : a + BLOCK + 6]).astype(np.uint64)
            n = min(BLOCK, self.n - a)
            for k in range(7):
                part = seg[k : k + n]
                words[a : a + len(part)] |= part << np.uint64(9 * (6 - k))
        out = self.folder.array(len(at), np.uint8)
        for a in range(1, len(at), BLOCK):
            some = np.asarray(at[a - 1 : a + BLOCK])
            out[a : a + len(some) - 1] = self._prefixes(words, some)
        return out

    def _prefixes(self, words: np.ndarray, at: np.ndarray) -> np.ndarray:
        out = np.zeros(len(at), np.int64)
        left, step = np.arange(1, len(at)), 0
        while len(left) and step < CAP:
            low, high = at[left - 1] + step, at[left] + step
            inside = (low < self.n) & (high < self.n)
            left, differ = left[inside], words[low[inside]] ^ words[high[inside]]
            odd = differ != 0
            bits = np.frexp(differ[odd].astype(np.float64))[1]  # at least the bit length, more by one if rounded up
            bits -= (bits > 0) & ((differ[odd] >> np.maximum(bits - 1, 0).astype(np.uint64)) == 0)
            out[left[odd]] = step + (63 - bits) // 9
            left = left[~odd]
            step += 7
        out[left] = CAP
        return np.minimum(out, CAP)[1:]

    def suffixes(self):
        """(char, positions, lcps) blocks in falling order; an lcp is with the next larger suffix, 0 where a character begins."""
        lms = self.sorted_lms()
        yield from self.induced(lms, self.common_prefixes(lms))


def order_of_names(names: np.ndarray, folder: Folder) -> np.ndarray:
    """Suffix order of a string of names (last one the only 0), as far as CAP characters of the text below it."""
    n, top = len(names), int(names.max())
    if top == n - 1:  # all different: a name is its rank
        order = folder.array(n, np.int64)
        for at in range(0, n, BLOCK):
            order[names[at : at + BLOCK]] = np.arange(at, min(n, at + BLOCK))
        return order
    if n > BASE_LENGTH and top < WIDE:
        inner, order, at = Sorter(names, folder), folder.array(n, np.int64), n
        for _, p, _ in inner.induced(inner.sorted_lms()):
            order[at - len(p) : at] = p[::-1]
            at -= len(p)
        return order
    return doubled(names, folder)


def _placed(classes: np.ndarray, free: np.ndarray) -> np.ndarray:
    """Places for a block of entries of these classes: each class's next free ones, in order; they are taken."""
    order = np.argsort(classes, kind="stable")
    own = classes[order]
    first = np.flatnonzero(np.diff(own, prepend=-1))
    sizes = np.diff(first, append=len(own))
    within = np.arange(len(own)) - np.repeat(first, sizes)
    out = np.empty(len(own), np.int64)
    out[order] = free[own] + within
    free[own[first]] += sizes
    return out


def doubled(names: np.ndarray, folder: Folder) -> np.ndarray:
    """Suffix order by doubling: suffixes taken in the order of what follows them go, block by block, to the next free place of their class."""
    n, step = len(names), 1
    rank, order = folder.array(n, np.int64), folder.array(n, np.int64)
    free = folder.array(n + 1, np.int64)
    for at in range(0, n, BLOCK):
        rank[at : at + BLOCK] = names[at : at + BLOCK]
        found, sizes = np.unique(names[at : at + BLOCK], return_counts=True)
        free[found + 1] += sizes
    total = 0
    for at in range(0, n + 1, BLOCK):
        free[at : at + BLOCK] = np.cumsum(free[at : at + BLOCK]) + total
        total = int(free[min(n, at + BLOCK - 1)])
    for at in range(0, n, BLOCK):
        order[_placed(np.asarray(rank[at : at + BLOCK]), free)] = np.arange(at, min(n, at + BLOCK))
    while True:
        # classes begin where the rank changes in the order
        free, classes, last = folder.array(n, np.int64), -1, -1
        for at in range(0, n, BLOCK):
            r = rank[order[at : at + BLOCK]]
            fresh = np.flatnonzero(np.diff(r, prepend=last))
            free[r[fresh]] = at + fresh
            classes, last = int(r[-1]), int(r[-1])
        if classes == n - 1 or 2 * step > CAP or step >= n:  # a name stands for two characters at least
            return order
        fresh_order = folder.array(n, np.int64)
        for at in range(max(0, n - step), n, BLOCK):  # nothing follows these: they are the least of their classes, the shorter the less
            some = np.arange(at, min(n, at + BLOCK))[::-1]
            fresh_order[_placed(rank[some], free)] = some
        for at in range(0, n, BLOCK):
            some = np.asarray(order[at : at + BLOCK]) - step
            some = some[some >= 0]
            if len(some):
                fresh_order[_placed(rank[some], free)] = some
        new, value, before = folder.array(n, np.int64), -1, (-1, -1)
        for at in range(0, n, BLOCK):
            some = np.asarray(fresh_order[at : at + BLOCK])
            own, ahead = rank[some], np.where(some + step < n, rank[np.minimum(some + step, n - 1)] + 1, 0)
            differ = (np.diff(own, prepend=before[0]) != 0) | (np.diff(ahead, prepend=before[1]) != 0)
            now = value + np.cumsum(differ)
            new[some] = now
            value, before = int(now[-1]), (int(own[-1]), int(ahead[-1]))
        rank, order, step = new, fresh_order, 2 * step


def sort_pieces(pieces: list[bytes], budget: int = 1 << 22):
    """(piece, offset, lcp) blocks in falling order of the suffixes of all pieces; an lcp is with the entry before, cut at CAP.

    Common prefixes never reach over a piece's end.  Files live in a temporary folder of the task that goes when the generator
    ends.
    """
    lengths = np.array([len(p) for p in pieces], np.int64)
    starts = np.concatenate(([0], np.cumsum(lengths + 1)))
    with tempfile.TemporaryDirectory(prefix="induced-") as path:
        n, folder = int(starts[-1]) + 1, Folder(path, budget)
        text = folder.array(n, np.uint16)
        for p, at in zip(pieces, starts.tolist()):
            text[at : at + len(p)] = np.frombuffer(p, np.uint8)
            text[at : at + len(p)] += 2
            text[at + len(p)] = 1
        text[n - 1] = 0
        for _, positions, lcps in Sorter(text, folder).suffixes():
            piece = np.searchsorted(starts, positions, side="right") - 1
            yield piece, positions - starts[piece], lcps
        del text

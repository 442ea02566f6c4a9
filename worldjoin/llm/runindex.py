"""A run-length index: run-compressed Burrows-Wheeler transform of many strings, with sampled run ends and matching statistics."""

from __future__ import annotations

import numpy as np

from worldjoin.llm.bytesops import U, group_starts, ranges

#: Ends every string; no UTF-8 text holds this byte.
END = 0xFF


def _rank_pairs(high: np.ndarray, *low: np.ndarray) -> np.ndarray:
    """Dense ranks of tuples of ranks below 2^21."""
    key = high.astype(U)
    for x in low:
        key = (key << U(21)) | x.astype(U)
    _, inverse = np.unique(key, return_inverse=True)
    return inverse


def suffix_order(text: np.ndarray) -> np.ndarray:
    """Suffixes of a concatenation of END-terminated strings, ordered up to their own END; equal ones by position.

    Ranks of 8 bytes, then of three times the length each round, until no two suffixes tie that are not over.
    """
    n = len(text)
    assert n < 1 << 21, "one index holds under 2 million bytes"
    stop = np.flatnonzero(text == END)
    left = stop[np.searchsorted(stop, np.arange(n))] - np.arange(n) + 1  # bytes up to and with the END
    padded = np.concatenate([text, np.zeros(8, np.uint8)]).astype(U)
    key = np.zeros(n, U)
    for k in range(8):
        key = (key << U(8)) | np.where(left > k, padded[k : k + n], U(0))
    _, rank = np.unique(key, return_inverse=True)
    rank, width = rank + 1, 8
    longest = int(left.max()) if n else 0
    while width < longest:
        further = [np.where(left > s, rank[np.minimum(np.arange(n) + s, n - 1)], 0) for s in (width, 2 * width)]
        rank = _rank_pairs(rank, *further) + 1
        width *= 3
    return np.argsort(rank, kind="stable")


class RunLengthIndex:
    """Index of byte strings (none holding END).

    Kept: the transform's runs (symbol, length), the text position at both ends of every run, and the text for comparing
    at mismatches. Matching statistics go right to left: while the run at the current row has the wanted
    symbol the match grows by one; otherwise the row jumps to the end of the run before or the head of the run after that has it, whichever
    sampled position agrees longer with the pattern.
    """

    def __init__(self, strings: list[bytes]):
        self.text = np.frombuffer(b"".join(s + b"\xff" for s in strings), np.uint8)
        self.starts = np.cumsum([0, *(len(s) + 1 for s in strings)])[:-1]
        order = suffix_order(self.text)
        self.size = len(order)
        symbol = self.text[order - 1] if self.size else self.text  # before the first string stands the last END
        head = group_starts(symbol)
        self.run_symbol, self.run_start = symbol[head], head
        last = np.append(head[1:], self.size) - 1
        self.head_sample, self.last_sample = order[head], order[last]
        length = np.diff(np.append(head, self.size))
        counts = np.bincount(symbol, minlength=256)
        self.first_row = np.concatenate([[0], np.cumsum(counts)])[:256]
        # rank at run heads: earlier rows with the run's symbol
        by = np.argsort(self.run_symbol, kind="stable")
        seen = np.cumsum(length[by]) - length[by]
        group = group_starts(self.run_symbol[by])
        base = np.repeat(seen[group], np.diff(np.append(group, len(by)))) if len(by) else seen
        self.run_rank = np.empty(len(by), np.int64)
        self.run_rank[by] = seen - base
        self.by_symbol = by  # runs of each symbol in order
        self.symbol_at = np.searchsorted(self.run_symbol[by], np.arange(257))
        self._order = order

    @property
    def runs(self) -> int:
        return len(self.run_symbol)

    def step(self, row: np.ndarray, symbol: np.ndarray, run: np.ndarray) -> np.ndarray:
        """Row of the suffix one symbol longer; run is that of row and has the symbol."""
        return self.first_row[symbol] + self.run_rank[run] + row - self.run_start[run]

    def _agree(self, at: np.ndarray, pattern: np.ndarray, place: np.ndarray, stop: np.ndarray) -> np.ndarray:
        """Bytes that the text at `at` shares with the pattern at `place` before `stop`."""
        out, live = np.zeros(len(at), np.int64), np.arange(len(at))
        while len(live):
            i, j = at[live] + out[live], place[live] + out[live]
            good = (j < stop[live]) & (i < self.size)
            good[good] = (self.text[i[good]] == pattern[j[good]]) & (self.text[i[good]] != END)
            live = live[good]
            out[live] += 1
        return out

    def matching_statistics(self, patterns: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """(length, row) for each byte of the concatenated patterns: the longest match starting there, and a row of the index that has it."""
        size = np.array([len(p) for p in patterns], np.int64)
        begin = np.cumsum(size) - size
        data = np.frombuffer(b"".join(patterns), np.uint8)
        length, rows = np.zeros(len(data), np.int64), np.zeros(len(data), np.int64)
        if not self.size or not len(data):
            return length, rows
        live = np.flatnonzero(size)
        row, match = np.zeros(len(live), np.int64), np.zeros(len(live), np.int64)
        position = np.full(len(live), int(self._order[0]))  # text position of the row, known while a run end or its steps lead here
        back = 0
        while len(live):
            at = begin[live] + size[live] - 1 - back
            c = data[at].astype(np.int64)
            run = np.searchsorted(self.run_start, row, "right") - 1
            miss = np.flatnonzero(self.run_symbol[run] != c)
            if len(miss):
                cm = c[miss]
                lo, hi = self.symbol_at[cm], self.symbol_at[cm + 1]
                absent = lo == hi
                # first run of the symbol after this one, among that symbol's runs
                nxt = self._next_run(run[miss], cm)
                has_next, has_prev = (nxt < hi) & ~absent, (nxt > lo) & ~absent
                place, stop = at[miss] + 1, (begin + size)[live[miss]]
                top = np.minimum(match[miss] + place, stop)
                down = np.where(has_next, self.by_symbol[np.minimum(nxt, len(self.by_symbol) - 1)], 0)
                up = np.where(has_prev, self.by_symbol[np.maximum(nxt - 1, 0)], 0)
                agree_down = np.where(has_next, self._agree(self.head_sample[down], data, place, top), -1)
                agree_up = np.where(has_prev, self._agree(self.last_sample[up], data, place, top), -1)
                go_down = agree_down >= agree_up
                run[miss] = np.where(go_down, down, up)
                row[miss] = np.where(go_down, self.run_start[down], np.append(self.run_start[1:], self.size)[up] - 1)
                position[miss] = np.where(go_down, self.head_sample[down], self.last_sample[up])
                match[miss] = np.where(absent, -1, np.maximum(agree_down, agree_up))
            ok = match >= 0
            row = np.where(ok, self.step(row, c, run), 0)
            position = np.where(ok, position - 1, int(self._order[0]))
            match = match + 1
            length[at], rows[at] = match, row
            back += 1
            keep = size[live] > back
            live, row, match, position = live[keep], row[keep], match[keep], position[keep]
        return length, rows

    def _next_run(self, run: np.ndarray, symbol: np.ndarray) -> np.ndarray:
        """Index in by_symbol of the first run of `symbol` after `run`."""
        if not hasattr(self, "_keys"):
            self._keys = self.run_symbol[self.by_symbol].astype(np.int64) * (self.runs + 1) + self.by_symbol
        return np.searchsorted(self._keys, symbol * (self.runs + 1) + run)

    def blocks(self, depth: int) -> np.ndarray:
        """For each row, the number of its block of rows that share their first `depth` bytes; rows of shorter strings get blocks of their own."""
        at = self._order
        stop = np.flatnonzero(self.text == END)
        room = stop[np.searchsorted(stop, at)] - at >= depth
        new = np.ones(self.size, bool)
        pair = np.flatnonzero(room[1:] & room[:-1])
        if len(pair):
            a, b = at[pair], at[pair + 1]
            same = np.ones(len(pair), bool)
            words = np.lib.stride_tricks.sliding_window_view(np.concatenate([self.text, np.zeros(8, np.uint8)]), 8)
            for k in [*range(0, depth - 7, 8), max(depth - 8, 0)]:
                left = np.flatnonzero(same)
                if depth >= 8:
                    same[left] = (words[a[left] + k] == words[b[left] + k]).all(1)
                else:
                    same[left] = (words[a[left], :depth] == words[b[left], :depth]).all(1)
            new[pair[same] + 1] = False
        return np.cumsum(new) - 1

    def least_by_block(self, depth: int, owner: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(block of each row, smallest owner of each block); owner[i] belongs to string i."""
        block = self.blocks(depth)
        string = np.searchsorted(self.starts, self._order, "right") - 1
        head = group_starts(block)
        return block, np.minimum.reduceat(owner[string], head) if self.size else np.zeros(0, np.int64)


def match_owners(strings: list[bytes], owner: np.ndarray, depth: int) -> list[np.ndarray]:
    """For each window of `depth` bytes of each string, the smallest owner of a string that has it.

    The index of the strings streams their own matching statistics; a window matches in full, and its row's block names the owner.
    """
    index = RunLengthIndex(strings)
    length, row = index.matching_statistics(strings)
    block, least = index.least_by_block(depth, owner)
    size = np.array([len(s) for s in strings], np.int64)
    count = np.maximum(size - depth + 1, 0)
    at = np.repeat(np.cumsum(size) - size, count) + ranges(count)
    assert (length[at] >= depth).all(), "an indexed string matches itself"
    return np.split(least[block[row[at]]], np.cumsum(count)[:-1])

"""A double-array trie over byte strings, and what walks it for many words at once."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np


class DoubleArray:
    """``base[s] + c`` is the child of node s under code c if ``check`` of it is s. Codes are byte + 1; code 0 is padding."""

    def __init__(self, keys: list[bytes], values: list[int]):
        children: list[dict[int, int]] = [{}]
        ends: dict[int, int] = {}
        for key, value in zip(keys, values, strict=True):
            at = 0
            for c in key:
                nxt = children[at].get(c + 1)
                if nxt is None:
                    nxt = children[at][c + 1] = len(children)
                    children.append({})
                at = nxt
            ends[at] = value
        size = len(children) * 2 + 1024
        base, check, value = [0] * size, [-1] * size, [-1] * size
        check[0], slot, todo, first = -2, {0: 0}, [0], 1
        for node in todo:
            kids = children[node]
            if not kids:
                continue
            codes = sorted(kids)
            at, tried = first, 0
            while True:
                while check[at] != -1:
                    at += 1
                b = at - codes[0]
                if b >= 0 and all(check[b + c] == -1 for c in codes):
                    break
                at, tried = at + 1, tried + 1
                if at + 600 >= size:
                    grow = size
                    base += [0] * grow
                    check += [-1] * grow
                    value += [-1] * grow
                    size += grow
            base[slot[node]] = b
            for c in codes:
                check[b + c] = slot[node]
                slot[kids[c]] = b + c
                value[b + c] = ends.get(kids[c], -1)
                todo.append(kids[c])
            if tried > 200:  # what lies before is nearly full
                first = at
            while check[first] != -1:
                first += 1
            if first + 600 >= size:
                base += [0] * size
                check += [-1] * size
                value += [-1] * size
                size *= 2
        top = max(slot.values()) + 600
        pad = lambda x, fill: np.array((x + [fill] * 600)[:top], dtype=np.int32)
        self.base, self.check, self.value = pad(base, 0), pad(check, -1), pad(value, -1)
        self.longest = max(map(len, keys), default=0)

    def matches(self, codes: np.ndarray, start: int, rows: np.ndarray) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        """From position start of the words in the given columns: (end, columns, values) of every key met, shortest first."""
        state = np.zeros(len(rows), dtype=np.int32)
        for j in range(start, min(len(codes), start + self.longest)):
            nxt = self.base[state] + codes[j, rows]
            ok = self.check[nxt] == state
            rows, state = rows[ok], nxt[ok]
            if not len(rows):
                return
            v = self.value[state]
            full = v >= 0
            if full.any():
                yield j + 1, rows[full], v[full]


def batches(words: list[bytes], most_bytes: int = 1 << 20) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Words of like length together: (their indexes, code matrix with a column for each, lengths)."""
    lengths = np.fromiter(map(len, words), dtype=np.int64, count=len(words))
    order = np.argsort(lengths, kind="stable")
    at = 0
    while at < len(order):
        shortest = lengths[order[at]]
        limit = shortest + max(2, shortest // 4)
        end = int(np.searchsorted(lengths[order], limit, side="right"))
        end = min(end, at + max(1, most_bytes // max(1, int(limit))))
        idx = order[at:end]
        own, width = lengths[idx], int(lengths[idx[-1]])
        flat = np.frombuffer(b"".join(words[i].ljust(width, b"\0") for i in idx), dtype=np.uint8).reshape(len(idx), width)
        codes = flat.T.astype(np.int32) + 1
        codes[np.arange(width)[:, None] >= own[None, :]] = 0
        yield idx, np.ascontiguousarray(codes), own
        at = end

"""The value similarities of whole batches: many pairs of strings at once in NumPy, equal to the functions of one pair.

Strings become rows of code points. Pairs are sorted by length and worked off in chunks of alike lengths, so that a cell of the
edit matrix is one operation over a chunk; a chunk's matrices have at most _CELLS cells. Few or very long pairs go one by one.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd

from dupforge.functions import similarity as S

_CELLS, _FEW = 1_500_000, 48


def _coded(values: list[str], pad: int, width: int) -> np.ndarray:
    """(width, n): code points + 1 of each value, filled up with ``pad``."""
    size = np.fromiter(map(len, values), np.int64, len(values))
    out = np.full((len(values), width), pad, np.int32)
    flat = np.frombuffer("".join(values).encode("utf-32-le", "surrogatepass"), np.int32) + 1
    out[np.arange(width) < size[:, None]] = flat
    return np.ascontiguousarray(out.T)


def _chunks(xs: list[str], ys: list[str]) -> Iterator[tuple[np.ndarray, bool]]:
    """(places, many): places of pairs of alike lengths, and whether they are enough for one chunk."""
    la, lb = (np.fromiter(map(len, v), np.int64, len(v)) for v in (xs, ys))
    order = np.lexsort((lb, la))
    start = 0
    while start < len(order):
        end = min(len(order), start + 8192)
        while end - start > 1:
            part = order[start:end]
            cells = int(la[part].max() + 1) * int(lb[part].max() + 1)
            if cells * (end - start) <= _CELLS and la[part[-1]] <= la[part[0]] + 4:
                break
            end = start + (end - start) // 2
        yield order[start:end], end - start >= _FEW
        start = end


def _dl_chunk(xs: list[str], ys: list[str]) -> np.ndarray:
    la, lb = (np.fromiter(map(len, v), np.int64, len(v)) for v in (xs, ys))
    rows, cols, n = int(la.max()), int(lb.max()), len(xs)
    a, b = _coded(xs, 0, rows), _coded(ys, -1, cols)
    h = np.empty((rows + 1, cols + 1, n), np.int16)
    h[0], h[:, 0] = np.arange(cols + 1, dtype=np.int16)[:, None], np.arange(rows + 1, dtype=np.int16)[:, None]
    last_row, place = np.zeros((cols, n), np.int16), np.arange(1, cols + 1, dtype=np.int16)[:, None]
    before, zero = np.zeros((cols, n), bool), np.zeros((1, n), np.int16)
    for i in range(1, rows + 1):
        same = b == a[i - 1]
        row = np.minimum(h[i - 1, 1:] + np.int16(1), h[i - 1, :-1] + (~same).view(np.int8))
        if i > 1:
            # Of transpositions, only those with nothing in between on one side can be cheaper than edits.
            last_col = np.concatenate([zero, np.maximum.accumulate(same * place, axis=0)[:-1]])
            j, at = np.nonzero((before & (last_col > 0)) | ((last_col == place - 1) & (last_col > 0) & (last_row > 0)))
            if at.size:
                x, y = last_row[j, at].astype(np.int64), last_col[j, at].astype(np.int64)
                row[j, at] = np.minimum(row[j, at], h[x - 1, y - 1, at] + (i - x - 1) + 1 + (j - y))
        for j in range(cols):
            np.minimum(row[j], h[i, j] + np.int16(1), out=h[i, j + 1])
        np.putmask(last_row, same, i)
        before = same
    return h[la, lb, np.arange(n)].astype(np.int64)


def _by_chunks(xs: list[str], ys: list[str], chunk: Callable, one: Callable, kind) -> np.ndarray:
    out = np.zeros(len(xs), kind)
    for at, many in _chunks(xs, ys):
        x, y = [xs[i] for i in at], [ys[i] for i in at]
        if many and len(x[-1]) and max(map(len, y)):
            out[at] = chunk(x, y)
        else:
            out[at] = [one(*p) for p in zip(x, y, strict=True)]
    return out


def dl_distances(xs: list[str], ys: list[str]) -> np.ndarray:
    return _by_chunks(xs, ys, _dl_chunk, S.dl_distance, np.int64)


def dl_similarities(xs: list[str], ys: list[str]) -> np.ndarray:
    longest = np.fromiter((max(len(x), len(y)) for x, y in zip(xs, ys, strict=True)), np.float64, len(xs))
    return np.where(longest > 0, 1.0 - dl_distances(xs, ys) / np.maximum(longest, 1), 1.0)


def _jaro_winkler_chunk(xs: list[str], ys: list[str]) -> np.ndarray:
    la, lb = (np.fromiter(map(len, v), np.int64, len(v)) for v in (xs, ys))
    rows, cols, n = int(la.max()), int(lb.max()), len(xs)
    a, b = _coded(xs, 0, rows), _coded(ys, -1, cols)
    reach = np.maximum(0, np.maximum(la, lb) // 2 - 1)
    far, taken, matched = int(reach.max()), np.zeros((cols, n), bool), np.zeros((rows, n), bool)
    for i in range(rows):
        for j in range(max(0, i - far), min(cols, i + far + 1)):
            m = (a[i] == b[j]) & ~taken[j] & ~matched[i] & (reach >= abs(i - j))
            taken[j] |= m
            matched[i] |= m
    m = matched.sum(axis=0)
    sides = []
    for codes, used in ((a, matched), (b, taken)):
        line = np.zeros((max(int(m.max()), 1), n), np.int32)
        i, k = np.nonzero(used)
        line[(np.cumsum(used, axis=0) - 1)[i, k], k] = codes[i, k]
        sides.append(line)
    moved, some = (sides[0] != sides[1]).sum(axis=0) // 2, np.maximum(m, 1)
    jaro = np.where(m > 0, (m / np.maximum(la, 1) + m / np.maximum(lb, 1) + (m - moved) / some) / 3, 0.0)
    head = min(4, rows, cols)
    same = np.cumprod(a[:head] == b[:head], axis=0).sum(axis=0)
    out = np.where(jaro <= 0.7, jaro, jaro + same * 0.1 * (1 - jaro))
    equal = np.fromiter((x == y for x, y in zip(xs, ys, strict=True)), bool, n)
    return np.where(equal, (la > 0).astype(float), out)


def jaro_winklers(xs: list[str], ys: list[str]) -> np.ndarray:
    return _by_chunks(xs, ys, _jaro_winkler_chunk, S.jaro_winkler_of, np.float64)


def distinct_pairs(x: np.ndarray, y: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(x, y, place): the distinct pairs of codes below n, and which of them each pair is."""
    place, keys = pd.factorize(x.astype(np.int64) * max(n, 1) + y)
    return keys // max(n, 1), keys % max(n, 1), place


def _monge_elkan(x: np.ndarray, y: np.ndarray, words: np.ndarray, begin: np.ndarray, size: np.ndarray, tokens: list[str]) -> np.ndarray:
    """Mean of both directions; all token pairs of all value pairs in one list, of which the distinct ones are compared."""
    na, nb = size[x], size[y]
    out, some = np.where((na == 0) & (nb == 0), 1.0, 0.0), np.flatnonzero((na > 0) & (nb > 0))
    if not some.size:
        return out
    x, y, na, nb = x[some], y[some], na[some], nb[some]

    many = na * nb
    each, start = np.repeat(np.arange(len(x)), many), np.cumsum(many) - many
    k = np.arange(len(each)) - start[each]
    u, v = words[begin[x][each] + k // nb[each]], words[begin[y][each] + k % nb[each]]
    u, v, place = distinct_pairs(np.minimum(u, v), np.maximum(u, v), len(tokens))
    sims = np.ones(len(u))
    if (unlike := np.flatnonzero(u != v)).size:
        sims[unlike] = dl_similarities([tokens[i] for i in u[unlike]], [tokens[i] for i in v[unlike]])
    sims = sims[place]

    def one_way(sims: np.ndarray, na: np.ndarray, nb: np.ndarray) -> np.ndarray:
        runs = np.repeat(nb, na)
        best = np.maximum.reduceat(sims, np.cumsum(runs) - runs)
        return np.add.reduceat(best, np.cumsum(na) - na) / na

    turned = sims[start[each] + k % na[each] * nb[each] + k // na[each]]
    out[some] = (one_way(sims, na, nb) + one_way(turned, nb, na)) / 2
    return out


def value_similarities4(xs: list[str], ys: list[str]) -> np.ndarray:
    values: dict[str, int] = {}
    for v in (*xs, *ys):
        values.setdefault(v, len(values))
    lower: dict[str, int] = dict(values)
    for v in values:
        lower.setdefault(v.lower(), len(lower))
    every = list(lower)
    plain = np.array([v.isascii() and v == v.upper() for v in every], bool)
    down = np.array([lower.get(v.lower(), 0) for v in every], np.int64)
    split = [v.split() for v in every]
    ids: dict[str, int] = {}
    words = np.array([ids.setdefault(t, len(ids)) for s in split for t in s], np.int64)
    size = np.fromiter(map(len, split), np.int64, len(split))
    begin, tokens = np.cumsum(size) - size, list(ids)
    alone = np.array([s == [v] for s, v in zip(split, every, strict=True)], bool)

    def part(x: np.ndarray, y: np.ndarray) -> np.ndarray:
        u, v, place = distinct_pairs(x, y, len(every))
        whole = dl_similarities([every[i] for i in u], [every[i] for i in v])
        both, many = whole.copy(), ~(alone[u] & alone[v])
        both[many] = _monge_elkan(u[many], v[many], words, begin, size, tokens)
        return (whole + both)[place]

    x, y = (np.array([values[v] for v in side], np.int64) for side in (xs, ys))
    total, cased = part(x, y), ~(plain[x] & plain[y])
    out = total / 2
    if cased.any():
        out[cased] = (total[cased] + part(down[x[cased]], down[y[cased]])) / 4
    return out


def gram_sets(values: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """(grams, sizes): the distinct trigrams of all values, value after value, ascending; a shorter value is its own gram."""
    size = np.fromiter(map(len, values), np.int64, len(values))
    code = np.frombuffer("".join(values).encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.int64) + 1
    code = np.concatenate([code, np.zeros(2, np.int64)])
    owner = np.repeat(np.arange(len(values)), size)
    at = np.arange(len(owner)) - np.repeat(np.cumsum(size) - size, size)
    left = size[owner] - at
    one, two, three = code[: len(owner)], np.where(left > 1, code[1 : len(owner) + 1], 0), np.where(left > 2, code[2 : len(owner) + 2], 0)
    kept = (left > 2) | ((at == 0) & (left == size[owner]) & (size[owner] < 3))
    gram, owner = (one | two << 21 | three << 42)[kept], owner[kept]
    empty = np.flatnonzero(size == 0)
    gram, owner = np.concatenate([gram, np.zeros(len(empty), np.int64)]), np.concatenate([owner, empty])
    order = np.lexsort((gram, owner))
    gram, owner = gram[order], owner[order]
    first = np.ones(len(gram), bool)
    first[1:] = (gram[1:] != gram[:-1]) | (owner[1:] != owner[:-1])
    return gram[first], np.bincount(owner[first], minlength=len(values))


_P1, _P2, _P3, _P4, _P5 = (np.uint64(x) for x in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5))


def _turned(h: np.ndarray, bits: int) -> np.ndarray:
    return (h << np.uint64(bits)) | (h >> np.uint64(64 - bits))


def _mixed(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(33))) * _P2
    h = (h ^ (h >> np.uint64(29))) * _P3
    return h ^ (h >> np.uint64(32))


def min_hashes(values: np.ndarray, sizes: np.ndarray, n: int) -> np.ndarray:
    """(rows, n): what ``similarity.min_hashes`` gives for rows of so many whole numbers each; no row may be empty.

    Spark's xxhash64(x, s) hashes x once for all seeds s and goes on from there.
    """
    out, ends, row = np.empty((len(sizes), n), np.int64), np.cumsum(sizes), 0
    while row < len(sizes):
        start = int(ends[row - 1]) if row else 0
        last = max(row + 1, int(np.searchsorted(ends, start + 32_768, "right")))
        x = values[start : int(ends[last - 1])].view(np.uint64)
        h = (np.uint64(42) + _P5 + np.uint64(8)) ^ (_turned(x * _P2, 31) * _P1)
        base = _mixed(_turned(h, 27) * _P1 + _P4) + _P5 + np.uint64(4)
        begin = ends[row:last] - sizes[row:last] - start
        for s in range(n):
            h = _mixed(_turned(base ^ np.uint64(s * int(_P1) & 0xFFFFFFFFFFFFFFFF), 23) * _P2 + _P3)
            out[row:last, s] = np.minimum.reduceat(h.view(np.int64), begin)
        row = last
    return out


def jaccards3(xs: list[str], ys: list[str]) -> np.ndarray:
    values: dict[str, int] = {}
    x, y = (np.array([values.setdefault(v, len(values)) for v in side], np.int64) for side in (xs, ys))
    gram, size = gram_sets(list(values))
    names, gram = np.unique(gram, return_inverse=True)
    begin, wide = np.cumsum(size) - size, len(names)
    owner = np.repeat(np.arange(len(values)), size)
    dense = len(values) * wide <= 100_000_000
    if dense:
        has = np.zeros(len(values) * wide, bool)
        has[owner * wide + gram] = True
    else:
        keys = owner * wide + gram  # ascending
    swap = size[x] > size[y]
    few, many = np.where(swap, y, x), np.where(swap, x, y)
    both, load, start = np.zeros(len(x), np.int64), np.cumsum(size[few]), 0
    while start < len(x):
        end = max(start + 1, int(np.searchsorted(load, (load[start - 1] if start else 0) + 4_000_000, "right")))
        n = size[few[start:end]]
        ends = np.cumsum(n)
        k = np.arange(ends[-1]) - np.repeat(ends - n, n)
        wanted = np.repeat(many[start:end], n) * wide + gram[np.repeat(begin[few[start:end]], n) + k]
        hit = has[wanted] if dense else keys[np.minimum(np.searchsorted(keys, wanted), len(keys) - 1)] == wanted
        both[start:end] = np.add.reduceat(hit, ends - n, dtype=np.int64)
        start = end
    return np.where(x == y, 1.0, both / (size[x] + size[y] - both))


#: Measures that don't mind the order of a pair.
SYMMETRIC = ("me_lev", "jaccard3")

#: The measures of ``similarity.MEASURES`` that detectors compare records by.
MANY: dict[str, Callable[[list[str], list[str]], np.ndarray]] = {"me_lev": value_similarities4, "jaro_winkler": jaro_winklers, "jaccard3": jaccards3}

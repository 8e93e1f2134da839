"""Removing later copies of long substrings with longest-previous-factor arrays.

A byte goes if a string of `LEAST` bytes that covers it also starts earlier (in a document of smaller id, or earlier in
the same one). On one text that is read off the suffix array: among the suffixes around a position in suffix order, the
nearest ones with a smaller position, before and after it (previous and next smaller values), share the longest prefix
with it that occurs earlier: the longest previous factor.

A corpus is first cut into small suffix problems that lose no match:

1. Every window of LEAST bytes chooses one of its 32-byte strings (the rightmost with the least hash), so equal windows
   choose equal strings at equal offsets. The windows of a document that choose one occurrence form a run; a run's bytes
   are its context. Contexts are dealt by the hash of the chosen string, hence equal windows meet.
2. Contexts that agree as a whole need no suffix order: the later ones are copies of the one before them in (document,
   start) order. Inside a batch their bytes are compared at once. Elsewhere the one before is asked for its bytes; the
   asked-for ranges of two documents are joined first, and no document is asked by more than one for each of its own
   contexts, however many copies there are. Only ranges whose bytes agree are removed.
3. Chosen strings that still have different contexts get their bytes, and longest previous factors over the contexts
   (suffix order, common prefixes, previous and next smaller places) tell which windows occur earlier.

A chosen string that a large part of the corpus holds (estimated on a sample of pieces of text; the sample only chooses
the route, not the result) isn't dealt as a group: its windows are dealt by their own hashes and go by 2. A group that
still outgrows a slab is worked on in blocks of equal windows. Tasks read their rows in the order of the chosen string
(Spark's sort, which spills) and hold some groups at a time.

Null texts are empty; texts shorter than LEAST lose nothing. A null id counts as the greatest. Rows that share an id
are not earlier than each other at the same start.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from catflow.llm.common import SLAB, as_long, lean, map_batches, mix64, settle, ship, slabs, table, utf8_column

LEAST, GRAM = 100, 32
SPAN = LEAST - GRAM + 1
ANCHOR, SPAN_ROW, WINDOW = 0, 1, 2
LAST_ID = (1 << 63) - 1
_ODD = [np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93)]
_BYTE = np.random.default_rng(11).integers(0, 1 << 64, 256, np.uint64)
_R = np.uint64(0xA0761D6478BD642F)
_R_INVERSE = np.uint64(pow(int(_R), -1, 1 << 64))
_POWERS: list[np.ndarray] = []


# ---------------------------------------------------------------- one text

def suffix_array(text: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Suffix array and ranks of a byte array, by prefix doubling."""
    n = len(text)
    rank, width = np.unique(text, return_inverse=True)[1].astype(np.int64), 1
    order = np.argsort(rank, kind="stable")
    while n and rank.max(initial=0) < n - 1:
        pair = (rank + 1) * (n + 1)
        pair[: n - width] += rank[width:] + 1 if width < n else 0
        values, rank = np.unique(pair, return_inverse=True)
        width *= 2
        order = np.argsort(rank, kind="stable")
    return order, rank


def nearest_smaller(place: np.ndarray, lcp: np.ndarray, enough: int = 0) -> np.ndarray:
    """For suffixes in suffix order: the length shared with the nearest one before that has a smaller place (0: none).

    lcp[r] is the common prefix of r-1 and r. Pointers jump in parallel: what lies between a suffix and its pointer is
    not smaller, so the pointer of the pointer is the next to ask. A search ends early where less than `enough` is left;
    what it returns then is below `enough`, but may be too large."""
    n = len(place)
    to, least = np.arange(n) - 1, lcp.astype(np.int64)
    open_ = np.flatnonzero(to >= 0)
    while len(open_):
        open_ = open_[(to[open_] >= 0) & (least[open_] >= enough) & (least[open_] > 0)]
        open_ = open_[place[to[open_]] >= place[open_]]
        by = to[open_]
        least[open_], to[open_] = np.minimum(least[open_], least[by]), to[by]
    return np.where(to >= 0, least, 0)


def previous_factors(place: np.ndarray, lcp: np.ndarray, enough: int = 0) -> np.ndarray:
    """Longest previous factors in suffix order: the better of the previous and the next smaller place (of lengths
    below `enough` only that is known)."""
    if not len(place):
        return np.zeros(0, np.int64)
    back = np.concatenate([lcp[:1] * 0, lcp[:0:-1]])  # the same from the other end
    before, after = nearest_smaller(place, np.concatenate([lcp[:1] * 0, lcp[1:]]), enough), nearest_smaller(place[::-1], back, enough)[::-1]
    return np.maximum(before, after)


def longest_previous_factor(text: bytes) -> np.ndarray:
    """LPF[i]: length of the longest prefix of text[i:] that also starts before i (overlaps count)."""
    data = np.frombuffer(text, np.uint8)
    n = len(data)
    order, rank = suffix_array(data)
    lcp, h = np.zeros(n, np.int64), 0  # lcp[r]: of the suffixes of ranks r-1 and r
    for i in range(n):
        if rank[i]:
            j = order[rank[i] - 1]
            while i + h < n and j + h < n and text[i + h] == text[j + h]:
                h += 1
            lcp[rank[i]] = h
            h = max(0, h - 1)
        else:
            h = 0
    lpf = np.zeros(n, np.int64)
    lpf[order] = previous_factors(order, lcp)
    return lpf


def window_factors(buffer: np.ndarray, starts: np.ndarray, doc: np.ndarray, at: np.ndarray, least: int = LEAST) -> np.ndarray:
    """For window starts in a buffer: the longest prefix of buffer[start:start+least] that also stands at a smaller
    (doc, at), as far as it is `least`; of shorter ones only that they are shorter.

    Suffix order to depth `least`: ranks of 8 bytes are doubled to 64, two of which cover `least`. Common prefixes of
    neighbours in that order come from the same ranks, longest first."""
    padded = np.concatenate([buffer, np.zeros(least + 8, np.uint8)])
    word = np.ndarray((len(buffer) + least,), ">u8", padded.tobytes(), strides=(1,)).astype(np.uint64)
    rank = np.unique(word, return_inverse=True)[1].astype(np.int32)
    ranks, width = [(8, rank)], 8
    while 2 * width <= least:
        pair = rank[:-width].astype(np.int64) * (len(rank) + 1) + rank[width:]
        rank = np.unique(pair, return_inverse=True)[1].astype(np.int32)
        width *= 2
        ranks.append((width, rank))
    pair = rank[starts].astype(np.int64) * (len(rank) + 1) + rank[starts + least - width]
    order = np.argsort(pair, kind="stable")
    first, second = starts[order[:-1]], starts[order[1:]]
    same = pair[order[1:]] == pair[order[:-1]]
    common = np.zeros(len(same), np.int64)
    for width, rank in reversed(ranks):
        common += np.where(rank[np.minimum(first + common, len(rank) - 1)] == rank[np.minimum(second + common, len(rank) - 1)], width, 0)
    lcp = np.concatenate([[0], np.where(same, least, np.minimum(common, least - 1))])
    by_place = np.lexsort((at, doc))
    place = np.empty(len(doc), np.int64)
    place[by_place] = np.cumsum(np.concatenate([[False], (doc[by_place][1:] != doc[by_place][:-1]) | (at[by_place][1:] != at[by_place][:-1])]))
    factors = np.empty(len(doc), np.int64)
    factors[order] = previous_factors(place[order], lcp, least)
    return factors


# ---------------------------------------------------------------- chosen strings and their contexts

def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if not _POWERS or len(_POWERS[0]) < n:
        with np.errstate(over="ignore"):
            _POWERS[:] = [np.concatenate([[np.uint64(1)], np.full(n - 1, r)]).astype(np.uint64).cumprod(dtype=np.uint64) for r in (_R, _R_INVERSE)]
    return _POWERS[0], _POWERS[1]


def _grams(data: np.ndarray) -> np.ndarray:
    """A hash of the GRAM bytes at each position."""
    raw = data.tobytes()
    n = len(raw) - GRAM + 1
    word = [np.ndarray((n,), "<u8", raw, offset=8 * i, strides=(1,)) for i in range(GRAM // 8)]
    h = word[0] * _ODD[0]
    for i in range(1, GRAM // 8):
        h ^= h >> np.uint64(32)
        h += word[i]
        h *= _ODD[i]
    h ^= h >> np.uint64(29)
    return h


def _choices(h: np.ndarray) -> np.ndarray:
    """Position of the rightmost least hash among the SPAN ones from each position on."""
    value, where, width = h, np.arange(len(h), dtype=np.int32), 1
    while width < SPAN:
        step = min(width, SPAN - width)
        left, right = value[:-step], value[step:]
        where = np.where(right <= left, where[step:], where[:-step])
        value = np.minimum(left, right)
        width += step
    return where


def runs(data: np.ndarray, bounds: np.ndarray) -> dict[str, np.ndarray]:
    """Runs of windows in the documents data[bounds[i]:bounds[i+1]]: row, h and c (hashes of chosen string and of
    context), s (first window, in data), n (windows), off (chosen string from the first window)."""
    if len(data) < LEAST:
        return {k: np.zeros(0, np.int64) for k in ("row", "h", "c", "s", "n", "off")} | {"grams": np.zeros(0, np.uint64), "sums": np.zeros(1, np.uint64)}
    h = _grams(data)
    pick = _choices(h)
    for a, b in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True):
        pick[max(a, b - LEAST + 1) : b] = -1
    edge = np.flatnonzero(pick[1:] != pick[:-1]) + 1
    first = np.concatenate([[0], edge])
    last = np.concatenate([edge, [len(pick)]])
    kept = pick[first] >= 0
    first, last = first[kept], last[kept]
    anchor = pick[first].astype(np.int64)
    power, inverse = _powers(len(data) + 1)
    sums = np.zeros(len(data) + 1, np.uint64)
    np.cumsum(_BYTE[data] * power[: len(data)], out=sums[1:])
    n, off = last - first, anchor - first
    content = (sums[last + LEAST - 1] - sums[first]) * inverse[first]
    c = mix64(content ^ (n * 128 + off).astype(np.uint64) * _ODD[1])
    return {"row": np.searchsorted(bounds, first, side="right") - 1, "h": as_long(h[anchor]), "c": as_long(c), "s": first, "n": n, "off": off, "grams": h, "sums": sums}


def _slab_runs(column: pa.Array):
    """(run arrays, offset of the slab in each row, rows) over a text column; long rows are cut into overlapping slabs."""
    raw, offsets = utf8_column(column)
    for a, b in slabs(np.diff(offsets)):
        if b - a > 1 or offsets[b] - offsets[a] <= 2 * SLAB:
            base = offsets[a:b]
            yield runs(raw[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a]), base - offsets[a], a
        else:
            for x in range(int(offsets[a]), int(offsets[b]), SLAB):
                y = min(x + SLAB + LEAST - 1, int(offsets[b]))
                yield runs(raw[x:y], np.array([0, y - x])), np.array([offsets[a] - x]), a


def _pack(start, n, off, kind):
    return ((start << 8 | n) << 8 | off) << 2 | kind


def _unpack(p):
    return p >> 18, p >> 10 & 255, p >> 2 & 255, p & 3


def _copies(h, c, doc, start):
    """The order by (h, c, doc, start), and which rows in that order equal the one before in h and c at a later place
    than the first such row's."""
    order = np.lexsort((start, doc, c, h))
    h, c, doc, start = h[order], c[order], doc[order], start[order]
    same = np.zeros(len(h), bool)
    same[1:] = (h[1:] == h[:-1]) & (c[1:] == c[:-1])
    head = np.maximum.accumulate(np.where(same, 0, np.arange(len(h))))
    return order, (doc != doc[head]) | (start != start[head])


def _before(doc, start):
    """For rows in that order: the nearest row before at another place."""
    fresh = np.ones(len(doc), bool)
    fresh[1:] = (doc[1:] != doc[:-1]) | (start[1:] != start[:-1])
    return np.maximum.accumulate(np.where(fresh, np.arange(len(doc)), 0)) - 1


def _segments(a: np.ndarray, b: np.ndarray, *keys: np.ndarray):
    """Ranges [a, b) of equal keys joined to maximal ones: the number of each range's one, and for each of those a
    member, its start and its end."""
    if not len(a):
        return a, a, a, a
    order = np.lexsort((a, *keys))
    other = np.ones(len(a), bool)
    other[1:] = np.logical_or.reduce([k[order[1:]] != k[order[:-1]] for k in keys])
    nth = np.cumsum(other) - 1
    wide = int(b.max()) + 1
    reach = np.maximum.accumulate(b[order] + nth * wide)
    new = np.ones(len(a), bool)
    new[1:] = a[order[1:]] + nth[1:] * wide > reach[:-1]
    head = np.flatnonzero(new)
    last = np.append(head[1:], len(a)) - 1
    number = np.empty(len(a), np.int64)
    number[order] = np.cumsum(new) - 1
    return number, order[head], a[order[head]], reach[last] - nth[last] * wide


def _union(doc: np.ndarray, a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The ranges of each document as maximal runs."""
    _, member, a, b = _segments(a, b, doc)
    return doc[member], a, b


def _cut_rows(columns: list, names: list[str], step: int = 1 << 17):
    for at in range(0, len(columns[0]), step):
        yield pa.RecordBatch.from_arrays([pa.array(x[at : at + step]) for x in columns], names)


def contexts(docs: DataFrame, hot: np.ndarray) -> DataFrame:
    """h, c, doc, pack of every run (or window of a hot string), equal ones of a batch already settled as spans."""
    ship(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(np.sort(hot))

    def work(batch):
        hot_set = shared.value
        ids = batch.column(0).to_numpy()
        parts = []
        for r, base, a in _slab_runs(batch.column(1)):
            if len(r["h"]):
                start = r["s"] - base[r["row"]]
                parts.append((r["h"], r["c"], a + r["row"], _pack(start, r["n"], r["off"], ANCHOR)))
                if len(hot_set) and (is_hot := np.isin(r["h"], hot_set)).any():
                    parts[-1] = tuple(p[~is_hot] for p in parts[-1])
                    n, s, row = r["n"][is_hot], r["s"][is_hot], r["row"][is_hot]
                    row = np.repeat(row, n)
                    s = np.repeat(s, n) + (np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n))
                    g, w = r["grams"], _window_hashes(r["sums"], s)
                    c = mix64(g[s] * _ODD[0] + mix64(g[s + GRAM] + _ODD[1]) + mix64(g[s + 2 * GRAM] * _ODD[2] + g[s + LEAST - GRAM]))
                    parts.append((as_long(w), as_long(c), a + row, _pack(s - base[row], 1, 0, WINDOW)))
        if parts:
            h, c, row, pack = (np.concatenate([p[i] for p in parts]).astype(np.int64) for i in range(4))
            order, again = _copies(h, c, ids[row], pack >> 18)
            h, c, row, pack = h[order], c[order], row[order], pack[order]
            kept = ~again
            start, n, _, _ = _unpack(pack)
            late = np.flatnonzero(again)
            twin = _before(ids[row], start)[late]
            a, b, src = start[late], (start + n)[late] + LEAST - 1, row[twin]
            number, member, a, b = _segments(a, b, row[late], src, start[twin] - start[late])
            raw, offsets = utf8_column(batch.column(1))
            own, other = offsets[row[late][member]] + a, offsets[src[member]] + a + (start[twin] - start[late])[member]
            agree = np.array([raw[x : x + w].tobytes() == raw[y : y + w].tobytes() for x, y, w in zip(own.tolist(), other.tolist(), (b - a).tolist(), strict=True)], bool)
            kept[late] = ~agree[number]
            d, x, y = _union(ids[row[late][member]][agree], a[agree], b[agree])
            # settled spans go anywhere: by their place, not by the string that many share
            gone = (as_long(mix64((d * 1_000_003 + x).astype(np.uint64))), y, d, _pack(x, 0, 0, SPAN_ROW))
            yield from _cut_rows([np.concatenate([p[kept], q]) for p, q in zip((h, c, ids[row], pack), gone, strict=True)], ["h", "c", "doc", "pack"])

    return map_batches(docs.select("doc", "text"), work, "h long, c long, doc long, pack long")


def _window_hashes(sums: np.ndarray, s: np.ndarray) -> np.ndarray:
    _, inverse = _powers(len(sums))
    return mix64((sums[s + LEAST] - sums[s]) * inverse[s])


def _whole_groups(batches, least: int):
    """Columns of rows sorted by the first one, some complete groups at a time (at least `least` rows, but for the last)."""
    held, rows = [], 0
    for batch in batches:
        held.append(batch)
        rows += batch.num_rows
        if rows < least:
            continue
        merged = pa.Table.from_batches(held).combine_chunks()
        key = merged.column(0).to_numpy()
        end = int(np.searchsorted(key, key[-1])) if len(key) else 0
        if end:
            yield merged.slice(0, end)
        held, rows = merged.slice(end).to_batches(), 0  # a group that goes on is asked again after as many rows
    if held and sum(b.num_rows for b in held):
        yield pa.Table.from_batches(held).combine_chunks()


FOUND = "h long, doc long, a long, b long, src long, at long"


def _compare(batches):
    """Of the rows of one task, sorted by h: settled spans (h and src null), ranges that seem to be copies of range `at`
    of document src (h null), and contexts whose chosen string has others (src null)."""
    for part in _whole_groups(batches, 1 << 18):
        h, c, doc, pack = (part.column(i).to_numpy() for i in range(4))
        done = pack & 3 == SPAN_ROW
        d, x, y = _union(doc[done], pack[done] >> 18, c[done])
        none = pa.nulls(len(d), pa.int64())
        yield pa.RecordBatch.from_arrays([none, pa.array(d), pa.array(x), pa.array(y), none, none], FOUND.replace(" long", "").split(", "))
        h, c, doc, pack = h[~done], c[~done], doc[~done], pack[~done]
        twin = np.zeros(len(h), bool)
        equal = h[1:] == h[:-1]
        twin[1:] |= equal
        twin[:-1] |= equal
        h, c, doc, pack = h[twin], c[twin], doc[twin], pack[twin]
        order, again = _copies(h, c, doc, pack >> 18)
        h, c, doc, pack = h[order], c[order], doc[order], pack[order]
        start, n, _, kind = _unpack(pack)
        late = np.flatnonzero(again)
        src = _before(doc, start)[late]
        shift = start[src] - start[late]
        _, member, a, b = _segments(start[late], (start + n)[late] + LEAST - 1, doc[late], doc[src], shift)
        yield pa.RecordBatch.from_arrays([pa.nulls(len(a), pa.int64()), *map(pa.array, (doc[late][member], a, b, doc[src][member], a + shift[member]))], FOUND.replace(" long", "").split(", "))
        rest = ~again & (kind == ANCHOR)
        h, c, doc, start, n = h[rest], c[rest], doc[rest], start[rest], n[rest]
        if len(h):
            new = np.concatenate([[True], h[1:] != h[:-1]])
            group = np.cumsum(new) - 1
            differs = np.bincount(group[1:], (c[1:] != c[:-1]) & ~new[1:], group[-1] + 1) > 0
            open_ = differs[group]
            h, doc, start, n = h[open_], doc[open_], start[open_], n[open_]
        none = pa.nulls(len(h), pa.int64())
        yield pa.RecordBatch.from_arrays([*map(pa.array, (h, doc, start, start + n + LEAST - 1)), none, none], FOUND.replace(" long", "").split(", "))


def _asked_for(batch, claims: bool):
    """Of documents with what is asked of them: the bytes of open contexts (h, doc, a, context) or those that later
    documents claim to repeat (doc, a, b, proof)."""
    cells, runs_ = batch.column(1).cast(pa.large_binary()), batch.column(2)
    names, held, size = ["doc", "a", "b", "proof"] if claims else ["h", "doc", "a", "context"], [], 0

    def out():
        cols = [np.concatenate([x[i] for x in held]) for i in range(3)]
        return pa.RecordBatch.from_arrays([*map(pa.array, cols), pa.array([x for h in held for x in h[3]], pa.binary())], names)

    for i in range(batch.num_rows):
        own = runs_[i].values
        h, a, b, to, at = (own.field(k).to_numpy(zero_copy_only=False) for k in range(5))
        body = cells[i].as_buffer().to_pybytes() if cells[i].is_valid else b""
        some = ((at >= 0) == claims) & (b <= len(body))
        h, a, b, to, at = h[some], a[some], b[some], to[some], at[some]
        if claims:
            shift = at - a
            _, member, a, b = _segments(a, b, to, shift)
            to, shift = to[member], shift[member]
            held.append((to, a + shift, b + shift, [body[x:y] for x, y in zip(a.tolist(), b.tolist(), strict=True)]))
        else:
            held.append((h, np.full(len(h), batch.column(0)[i].as_py()), a, [body[x:y] for x, y in zip(a.tolist(), b.tolist(), strict=True)]))
        size += int((b - a).sum())
        if size > 1 << 22:
            yield out()
            held, size = [], 0
    if held:
        yield out()


def _spans_of(doc, a):
    """Windows that go, as spans."""
    d, x, y = _union(doc, a, a + LEAST)
    return pa.RecordBatch.from_arrays([pa.array(d), pa.array(x), pa.array(y)], ["doc", "a", "b"])


def _suffixes(batches):
    """Spans of the windows that occur earlier among the contexts of their chosen string; rows sorted by h."""
    for part in _whole_groups(batches, 1 << 13):
        h, doc, at = (part.column(i).to_numpy() for i in range(3))
        body = part.column(3).to_pylist()
        size = np.array([len(x) for x in body])
        groups = np.flatnonzero(np.concatenate([[True], h[1:] != h[:-1]]))
        for a, b in slabs(np.add.reduceat(size, groups)):
            lo, hi = groups[a], groups[b] if b < len(groups) else len(h)
            if size[lo:hi].sum() > 4 * SLAB:
                yield from _blocks(body[lo:hi], size[lo:hi], doc[lo:hi], at[lo:hi])
                continue
            n = size[lo:hi] - LEAST + 1
            base = np.cumsum(size[lo:hi]) - size[lo:hi]
            own = np.repeat(np.arange(hi - lo), n)
            step = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
            factors = window_factors(np.frombuffer(b"".join(body[lo:hi]), np.uint8), base[own] + step, doc[lo:hi][own], at[lo:hi][own] + step)
            own, step = own[factors >= LEAST], step[factors >= LEAST]
            if len(own):
                yield _spans_of(doc[lo:hi][own], at[lo:hi][own] + step)


def _blocks(body: list[bytes], size: np.ndarray, doc: np.ndarray, at: np.ndarray, most: int = 1 << 21, block: int = 1 << 14):
    """`_suffixes` for one large group: windows whose hashes agree are ordered some at a time, by parts of the hashes."""
    parts = -(-int((size - LEAST + 1).sum()) // most)
    for part in range(parts):
        found = []
        for a, b in slabs(size):
            data, n = np.frombuffer(b"".join(body[a:b]), np.uint8), size[a:b] - LEAST + 1
            sums = np.zeros(len(data) + 1, np.uint64)
            np.cumsum(_BYTE[data] * _powers(len(data) + 1)[0][: len(data)], out=sums[1:])
            own = np.repeat(np.arange(a, b), n)
            step = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
            key = _window_hashes(sums, np.repeat(np.cumsum(size[a:b]) - size[a:b], n) + step)
            some = key % np.uint64(parts) == part
            found.append((key[some], own[some], step[some]))
        key, own, step = (np.concatenate([f[i] for f in found]) for i in range(3))
        order = np.lexsort((at[own] + step, doc[own], key))
        key, own, step = key[order], own[order], step[order]
        first = np.searchsorted(key, key)  # of the windows with this hash
        for x in range(0, len(key), block):
            rows = np.arange(x, min(x + block, len(key)))
            rows = np.concatenate([first[x : x + 1], rows]) if first[x] < x else rows
            text = b"".join([body[i][k : k + LEAST] for i, k in zip(own[rows].tolist(), step[rows].tolist(), strict=True)])
            place = at[own[rows]] + step[rows]
            again = window_factors(np.frombuffer(text, np.uint8), np.arange(len(rows)) * LEAST, doc[own[rows]], place) >= LEAST
            if again.any():
                yield _spans_of(doc[own[rows]][again], place[again])


def hot_strings(docs: DataFrame, least_docs: int = 4000, most_docs: int = 1_000_000, often: int = 64, piece: int = 1 << 13) -> np.ndarray:
    """Chosen strings with at least `often` occurrences in a sample of the pieces of all texts: one in 64, but more of
    fewer than 64 * least_docs documents and at most as many as most_docs of them have. At most (contexts of the
    sample) / often strings come back, so their list has a fixed bound."""
    n = docs.count()
    share = min(1.0, max(1 / 64, least_docs / max(n, 1)), most_docs / max(n, 1))
    ship(docs.sparkSession)

    def work(batch):
        ids = batch.column(0).to_numpy()
        raw, offsets = utf8_column(batch.column(1))
        size = np.diff(offsets)
        count = -(-size // piece)
        row = np.repeat(np.arange(len(size)), count)
        nth = np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count)
        draw = mix64((ids[row] * 1_000_003 + nth).astype(np.uint64) + _ODD[3])
        picked = np.flatnonzero(draw.astype(np.float64) <= share * 2.0**64)
        for i in range(0, len(picked), 64):
            some = picked[i : i + 64]
            x = offsets[row[some]] + nth[some] * piece
            y = np.minimum(x + piece + LEAST - 1, offsets[row[some] + 1])
            data = np.concatenate([raw[p:q] for p, q in zip(x.tolist(), y.tolist(), strict=True)])
            yield pa.RecordBatch.from_arrays([pa.array(runs(data, np.concatenate([[0], np.cumsum(y - x)]))["h"].astype(np.int64))], ["h"])

    counted = map_batches(docs.select("doc", "text"), work, "h long").groupBy("h").count()
    return np.array([r["h"] for r in counted.where(F.col("count") >= often).select("h").collect()], np.int64)


def repeated_spans(docs: DataFrame) -> DataFrame:
    """doc, a, b, proof: byte ranges that a string standing earlier covers (they may overlap); where proof is not null
    only if the range has these bytes. docs: doc, text."""
    dealt = contexts(docs, hot_strings(docs)).repartition("h").sortWithinPartitions("h")
    found = settle(dealt.mapInArrow(lean(_compare), FOUND), "lpf-contexts")
    nothing = F.lit(0).cast("long")
    open_ = found.where(F.col("h").isNotNull()).select("doc", F.struct("h", "a", "b", nothing.alias("to"), F.lit(-1).cast("long").alias("at")).alias("run"))
    asked = found.where(F.col("src").isNotNull()).select(F.col("src").alias("doc"), F.struct(nothing.alias("h"), F.col("at").alias("a"), (F.col("at") + F.col("b") - F.col("a")).alias("b"), F.col("doc").alias("to"), F.col("a").alias("at")).alias("run"))
    wanted = open_.unionByName(asked).groupBy("doc").agg(F.collect_list("run").alias("runs"))
    texts = docs.select("doc", "text").join(wanted.hint("shuffle_hash"), "doc").select("doc", "text", "runs")
    bodies = map_batches(texts, lambda batch: _asked_for(batch, False), "h long, doc long, a long, context binary")
    spans = bodies.repartition("h").sortWithinPartitions("h").mapInArrow(lean(_suffixes), "doc long, a long, b long")
    proofs = map_batches(texts, lambda batch: _asked_for(batch, True), "doc long, a long, b long, proof binary")
    settled = found.where(F.col("h").isNull() & F.col("src").isNull()).select("doc", "a", "b")
    return settled.unionByName(spans).withColumn("proof", F.lit(None).cast("binary")).unionByName(proofs)


def _joined(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Union of ranges as maximal runs."""
    order = np.argsort(a, kind="stable")
    a, b = a[order], np.maximum.accumulate(b[order])
    new = np.concatenate([[True], a[1:] > b[:-1]])
    first = np.flatnonzero(new)
    return a[first], b[np.append(first[1:], len(a)) - 1]


SPANS, PLACE = "_catflow_spans", "_catflow_doc"


def _proved(body: bytes, spans: pa.Scalar) -> tuple[list[int], list[int]]:
    """Starts and ends of the maximal ranges of a text that go."""
    if not spans.is_valid or not len(spans.values):
        return [], []
    a, b = (spans.values.field(i).to_numpy() for i in range(2))
    proofs = spans.values.field(2)
    fine = np.array([proof is None or body[x:y] == proof for x, y, proof in zip(a.tolist(), b.tolist(), proofs.to_pylist(), strict=True)], bool) if proofs.null_count < len(proofs) else np.ones(len(a), bool)
    fine &= b <= len(body)
    if not fine.any():
        return [], []
    a, b = _joined(a[fine], b[fine])
    return a.tolist(), b.tolist()


def with_spans(docs: DataFrame) -> DataFrame:
    """The rows of `docs` with SPANS: the ranges to remove (null: none)."""
    keyed = docs.withColumn(PLACE, F.coalesce(F.col("doc_id").cast("long"), F.lit(LAST_ID)))
    spans = repeated_spans(keyed.select(F.col(PLACE).alias("doc"), "text")).groupBy(F.col("doc").alias(PLACE)).agg(F.collect_list(F.struct("a", "b", "proof")).alias(SPANS))
    return keyed.join(spans.hint("shuffle_hash"), PLACE, "left").drop(PLACE)


def removals(docs: DataFrame) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 of every document."""

    def work(batch):
        cells, spans, rows = batch.column(1).cast(pa.large_binary()), batch.column(2), []
        for i in range(batch.num_rows):
            body = cells[i].as_buffer().to_pybytes() if cells[i].is_valid else b""
            a, b = _proved(body, spans[i])
            kept = b"".join(body[x:y] for x, y in zip([0, *b], [*a, len(body)], strict=True)) if a else body
            rows.append((len(body), len(body) - len(kept), len(a), hashlib.sha256(kept).hexdigest()))
        cols = list(zip(*rows, strict=True))
        yield pa.RecordBatch.from_arrays([batch.column(0), *[pa.array(c, k) for c, k in zip(cols, (pa.int64(), pa.int64(), pa.int64(), pa.string()), strict=True)]], ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])

    return map_batches(with_spans(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")).select("doc_id", "text", SPANS), work, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")


def deduplicated(docs: DataFrame) -> DataFrame:
    """`docs` with later copies cut out of `text`. Ranges shrink to whole characters; a text that goes whole is empty."""
    names = docs.columns

    def work(batch):
        cells, spans, out = batch.column(0), batch.column(1), []
        for i in range(batch.num_rows):
            text = cells[i].as_py()
            body = (text or "").encode()
            a, b = _proved(body, spans[i])
            if a:
                keep, pos = [], 0
                for x, y in zip(a, b, strict=True):
                    while x < y and body[x] & 0xC0 == 0x80:
                        x += 1
                    while y > x and y < len(body) and body[y] & 0xC0 == 0x80:
                        y -= 1
                    keep.append(body[pos:x])
                    pos = max(y, x)
                text = b"".join([*keep, body[pos:]]).decode()
            out.append(text)
        yield pa.RecordBatch.from_arrays([pa.array(out, pa.string()), *batch.columns[2:]], ["text", *batch.schema.names[2:]])

    rest = [c for c in names if c != "text"]
    marked = with_spans(docs).select("text", SPANS, *[F.col(f"`{c}`") for c in rest])
    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema.fields if f.name != "text")
    return map_batches(marked, work, f"text string, {fields}").select(*[F.col(f"`{c}`") for c in names])


def op6_lpf_dedup(spark, sf_dir):
    return removals(table(spark, sf_dir, "documents"))

"""SentencePiece encoding and decoding by a max-plus scan over chunks.

A segmentation is a path through the lattice of a text's pieces. For unigram models a piece weighs its log probability;
for BPE models a piece weighs 0, and two pieces may stand side by side only if merging their joint text gives just these
two: the one path that is left is what the merges give. Either way the best path is a product of matrices in the
(max, +) algebra, which is associative:

1. Each chunk yields a transfer matrix between boundary states: how far the piece over the left border reaches into the
   chunk and which piece it is, and the same at its right border.
2. Neighbouring matrices are multiplied, FAN at a time, in a tree whose nodes different tasks work on; then each node,
   whose outer states are known from above, finds the states at its inner borders. No task sees more than FAN matrices.
3. Each chunk is traced back on its own between its two states.

At a safe cut (between two characters that stand side by side in no piece: before a blank after a non-blank, mostly
between words and punctuation, and around characters that no longer piece holds) there is a single state, so matrices have
rank one there, most chunks end in one, and the text between two cuts is solved once for many rows and remembered.

Blanks are the model's own mark, with one put in front; characters without a piece become byte pieces. A mark that
stands in the text itself is written as bytes, so decoding returns every text exactly. Null stays null, an empty text has
no pieces.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce
from itertools import pairwise
from struct import pack

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from catflow.llm.common import lean, settle, ship, slabs, table
from catflow.llm.language import packed_rows

MODEL = "/opt/tokenizers/piece_bpe_32k.model"
MARK = "▁"
#: Texts above GIANT characters are cut into chunks of CHUNK, which different tasks solve.
GIANT, CHUNK, FAN = 65_536, 32_768, 16
FREE = (0, -1)
#: Units and pairs of pieces that a worker remembers at most (units: twice, those of late and those before).
UNITS_KEPT, PAIRS_KEPT = 40_000, 300_000
#: Paths of units up to so many characters are followed side by side, as long as so many are left.
SHORT, MANY = 64, 32


@dataclass
class Pieces:
    vocab: dict[str, int]
    texts: list[str]
    scores: list[float]
    byte_ids: list[int]
    merges: bool
    longest: int
    inner: frozenset[str]  # pairs of characters side by side in a piece; between all others a text may be cut
    _pairs: dict[int, bool] = field(default_factory=dict)
    _memo: dict[str, bytes] = field(default_factory=dict)
    _before: dict[str, bytes] = field(default_factory=dict)
    _trie: dict = field(default_factory=dict)
    _raw: list[bytes] = field(default_factory=list)
    _sides: tuple[np.ndarray, np.ndarray] | None = None
    _packed: tuple[np.ndarray, np.ndarray, np.ndarray] | None = None
    unknown: float = 0.0

    def __getstate__(self):
        return {**self.__dict__, "_pairs": {}, "_memo": {}, "_before": {}, "_trie": {}, "_raw": [], "_sides": None, "_packed": None}

    @classmethod
    def make(cls, pieces: list[tuple[str, float]], byte_ids: list[int], merges: bool, normal: list[bool] | None = None) -> Pieces:
        vocab = {p: i for i, (p, _) in enumerate(pieces) if (normal[i] if normal else True) and p}
        inner = frozenset(x + y for p in vocab for x, y in pairwise(p))
        return cls(vocab, [p for p, _ in pieces], [s for _, s in pieces], byte_ids, merges, max(map(len, vocab)), inner)

    @classmethod
    def load(cls, path: str = MODEL) -> Pieces:
        """A model file of the sentencepiece library. Its kind is seen from its scores: BPE models number their merges."""
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=path)
        n = sp.get_piece_size()
        normal = [not (sp.is_control(i) or sp.is_unknown(i) or sp.is_byte(i) or sp.is_unused(i)) for i in range(n)]
        bytes_ = [sp.piece_to_id(f"<0x{b:02X}>") for b in range(256)]
        scores = [sp.get_score(i) for i in range(n)]
        whole = [s for s, ok in zip(scores, normal, strict=True) if ok]
        return cls.make([(sp.id_to_piece(i), scores[i]) for i in range(n)], bytes_, all(float(s).is_integer() for s in whole), normal)

    # ------------------------------------------------------------ the lattice

    def merged(self, text: str) -> list[str]:
        """What the merges make of a text: the adjacent pair whose joint piece scores best, leftmost first, again and again."""
        none, vocab, scores = float("-inf"), self.vocab, self.scores
        worth = lambda joint: scores[t] if (t := vocab.get(joint)) is not None else none
        out = list(text)
        rank = [worth(x + y) for x, y in pairwise(out)]
        while rank and (best := max(rank)) > none:
            at = rank.index(best)
            out[at : at + 2] = [out[at] + out[at + 1]]
            del rank[at]
            if at:
                rank[at - 1] = worth(out[at - 1] + out[at])
            if at < len(rank):
                rank[at] = worth(out[at] + out[at + 1])
        return out

    def fits(self, left: int, right: int) -> bool:
        """May `right` follow `left`? Pieces of one character without an id (negative) stop every merge."""
        if not self.merges or left < 0 or right < 0:
            return True
        key = left << 24 | right
        known = self._pairs.get(key)
        if known is None:
            x, y = self.texts[left], self.texts[right]
            if len(self._pairs) >= PAIRS_KEPT:
                self._pairs.clear()
            known = self._pairs[key] = self.merged(x + y) == [x, y]
        return known

    def solve(self, text: str, first: int = 0, last: int = -1, end: int | None = None) -> tuple[list[float], list[int], list[int]]:
        """Best paths from position `first` (after piece `last`) to every position, of pieces that start before `end`:
        weight, where the last piece starts, and its id (-1 at `first`, -2 for a character without a piece)."""
        n, none = len(text), float("-inf")
        end = n if end is None else min(end, n)
        weight, start, piece = [none] * (n + 1), [0] * (n + 1), [-1] * (n + 1)
        weight[first], piece[first] = 0.0, last
        trie, scores, merges, pairs = self.trie(), self.scores, self.merges, self._pairs
        low = 0.0 if merges else self.unknown
        for j in range(first, end):
            base = weight[j]
            if base == none:
                continue
            node, i, left = trie.get(text[j]), j, piece[j]
            if node is None:
                if base + low > weight[j + 1]:
                    weight[j + 1], start[j + 1], piece[j + 1] = base + low, j, -2
                continue
            while node is not None:
                i += 1
                t = node.get("")
                if t is not None:
                    w = base if merges else base + scores[t]
                    if w > weight[i]:
                        fits = True
                        if merges and left >= 0 and (fits := pairs.get(left << 24 | t)) is None:
                            fits = self.fits(left, t)
                        if fits:
                            weight[i], start[i], piece[i] = w, j, t
                node = node.get(text[i]) if i < n else None
        return weight, start, piece

    def trie(self) -> dict:
        """Nested dictionaries by character; "" holds the id of the piece that ends there."""
        if not self._trie:
            for p, t in self.vocab.items():
                node = self._trie
                for c in p:
                    node = node.setdefault(c, {})
                node[""] = t
            self.unknown = min(self.scores) - 10.0
        return self._trie

    def trace(self, text: str, start: list[int], piece: list[int], first: int, at: int) -> list[int]:
        ids: list[int] = []
        while at > first:
            t = piece[at]
            ids += [t] if t >= 0 else [self.byte_ids[b] for b in reversed(text[start[at] : at].encode())]
            at = start[at]
        return ids[::-1]

    def only_path(self, text: str) -> list[int] | None:
        """The one path of a BPE lattice, found by following the longest piece that fits and going back where none does.

        Every prefix of a text has one valid last piece, so an end from which no path goes on is never tried again."""
        trie, pairs, n = self.trie(), self._pairs, len(text)
        ids, trail, dead = [], [], set()
        pos, left, ways = 0, -1, None
        while pos < n:
            if ways is None:
                node, i, ways = trie.get(text[pos]), pos, []
                while node is not None:
                    i += 1
                    if (t := node.get("")) is not None:
                        ways.append((i, t))
                    node = node.get(text[i]) if i < n else None
                if not ways:
                    ways.append((pos + 1, -2))
            while ways:
                to, t = ways.pop()
                if to not in dead:
                    if left < 0 or t < 0:
                        break
                    fits = pairs.get(left << 24 | t)
                    if self.fits(left, t) if fits is None else fits:
                        break
            else:
                if not trail:
                    return None
                dead.add(pos)
                pos, left, ways = trail.pop()
                ids.pop()
                continue
            trail.append((pos, left, ways))
            ids.append(t)
            pos, left, ways = to, t, None
        if min(ids, default=0) >= 0:
            return ids
        ends = [p for p, _, _ in trail] + [n]
        return [x for t, a, b in zip(ids, ends, ends[1:], strict=False) for x in ([t] if t >= 0 else [self.byte_ids[c] for c in text[a:b].encode()])]

    def only_paths(self, texts: list[str]) -> list[bytes | None]:
        """`only_path` of many texts side by side, as 32-bit numbers; None where a text is to be solved on its own.

        Texts lie one after another, each with a place for its end. A place's bits are the lengths of the pieces that start
        there and were not tried yet; `came` and `piece` tell from where and by which piece a place was reached."""
        owner, to, at_state = self.packed()
        sizes = np.array([len(x) + 1 for x in texts])
        stop = np.cumsum(sizes) - 1
        start = stop - sizes + 1
        kinds = self.kinds("\n".join([*texts, ""]))
        kinds[stop] = 0
        n = len(kinds)
        match, tries = np.full((self.longest + 1, n), -1, np.int32), np.zeros(n, np.int64)
        at, state = np.flatnonzero(kinds), np.zeros(np.count_nonzero(kinds), np.intp)
        for d in range(1, self.longest + 1):
            edge = state + kinds[at + d - 1]
            live = owner[edge] == state
            at, state = at[live], to[edge[live]]
            t = at_state[state]
            ends = t >= 0
            match[d, at[ends]] = t[ends]
            tries[at[ends]] |= 1 << d
        bare = tries == 0
        bare[stop] = False
        pos, open_ = start.copy(), np.flatnonzero(~np.logical_or.reduceat(bare, start))
        came, piece, dead = np.full(n, -1), np.full(n, -1), np.zeros(n, bool)
        while len(open_) >= MANY:
            here = pos[open_]
            left = tries[here]
            stuck = left == 0
            if stuck.any():
                dead[here[stuck]] = True
                pos[open_[stuck]] = came[here[stuck]]
                open_ = open_[pos[open_] >= 0]  # no path at all
                here, left = pos[open_], tries[pos[open_]]
            d = np.frexp(left.astype(float))[1] - 1
            go = d > 0  # the others go back once more
            own, here, left, d = open_[go], here[go], left[go], d[go]
            tries[here] = left ^ (1 << d)
            t, there, before = match[d, here], here + d, piece[here]
            fits = ~dead[there]
            ask = fits & (before >= 0)
            fits[ask] = self._fit(before[ask] << 24 | t[ask])
            there = there[fits]
            came[there], piece[there], pos[own[fits]] = here[fits], t[fits], there
            open_ = open_[pos[open_] != stop[open_]]
        done, on = pos == stop, np.zeros(n, bool)
        at = stop[done]
        while len(at):
            on[at] = True
            at = came[at]
            at = at[came[at] >= 0]
        ids, count = piece[on].astype(np.int32).tobytes(), np.cumsum(on) * 4
        return [ids[a:b] if ok else None for a, b, ok in zip(count[start].tolist(), count[stop].tolist(), done.tolist(), strict=True)]

    def _fit(self, keys: np.ndarray) -> list[bool]:
        known = list(map(self._pairs.get, keys.tolist()))
        if None in known:
            known = [self.fits(k >> 24, k & 0xFFFFFF) if fits is None else fits for k, fits in zip(keys.tolist(), known, strict=True)]
        return known

    def packed(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """The trie over kinds of characters as arrays: a state's row of next states, and the id of the piece that ends there."""
        if self._packed is None:
            nodes, rows, kind = [self.trie()], [], {c: k for k, c in enumerate(self._letters(), 1)}
            for node in nodes:
                rows.append({})
                for c in node.keys() & kind.keys():
                    rows[-1][kind[c]] = len(nodes)
                    nodes.append(node[c])
            base, owner, to = packed_rows(rows, len(kind) + 1)
            base, at_state = np.array(base), np.full(len(to), -1)
            at_state[base] = [node.get("", -1) for node in nodes]
            self._packed = owner, base[to], at_state
        return self._packed

    def unit(self, text: str) -> bytes:
        """Ids of a text between two safe cuts, as 32-bit numbers."""
        ids = self.only_path(text) if self.merges else None
        if ids is None:
            _, start, piece = self.solve(text)
            ids = self.trace(text, start, piece, 0, len(text))
        return pack(f"{len(ids)}i", *ids)

    def units(self, texts: set[str]) -> dict[str, bytes]:
        """Ids of texts between two safe cuts; what is not remembered is solved, once each."""
        known = {x: ids for x in texts if (ids := self._memo.get(x) or self._before.get(x))}
        fresh = [x for x in texts if x not in known]
        short = [x for x in fresh if 1 < len(x) <= SHORT] if self.merges and self.longest < 50 else []
        if len(short) >= MANY:
            known |= {x: ids for x, ids in zip(short, self.only_paths(short), strict=True) if ids}
        known |= {x: self.unit(x) for x in fresh if x not in known}
        for x, ids in known.items():
            if len(self._memo) >= UNITS_KEPT:  # what is used again moves on, the rest goes
                self._before, self._memo = self._memo, {}
            if len(x) <= SHORT:
                self._memo[x] = ids
        return known

    # ------------------------------------------------------------ whole texts

    def marked(self, text: str) -> str:
        return MARK + text.replace(" ", MARK) if text else ""

    def stretches(self, text: str) -> list[str]:
        """A whole text between its safe cuts. The mark's own character becomes bytes ("" here); nothing merges across it."""
        if MARK not in text:
            return self.split(self.marked(text))
        first, *rest = (part.replace(" ", MARK) for part in text.split(MARK))
        return [*self.split(MARK + first), *(x for part in rest for x in ("", *self.split(part)))]

    def solved(self, stretches: set[str]) -> dict[str, bytes]:
        """Ids of stretches of texts."""
        return self.units(stretches - {""}) | {"": pack(f"{len(MARK.encode())}i", *(self.byte_ids[b] for b in MARK.encode()))}

    def encode(self, text: str) -> np.ndarray:
        """Ids of a whole text in one task."""
        return self._joined(self.stretches(text))

    def encode_rows(self, texts: pa.Array) -> pa.Array:
        """Ids of many whole texts in one task (null for null); what they share is looked up or solved once."""
        rows = [self.stretches(x) if x else [] for x in texts.to_pylist()]
        known = self.solved(set().union(*rows)).__getitem__
        ids = [b"".join(map(known, row)) for row in rows]
        ends = np.cumsum([0, *(len(x) // 4 for x in ids)], dtype=np.int32)
        values = pa.Array.from_buffers(pa.int32(), int(ends[-1]), [None, pa.py_buffer(b"".join(ids))])
        return pa.ListArray.from_arrays(pa.array(ends), values, mask=texts.is_null())

    def _plain(self, marked: str) -> np.ndarray:
        return self._joined(self.split(marked))

    def _joined(self, stretches: list[str]) -> np.ndarray:
        return np.frombuffer(b"".join(map(self.solved(set(stretches)).__getitem__, stretches)), np.int32)

    def decode(self, ids) -> str:
        if not self._raw:
            self._raw = [p.replace(MARK, " ").encode() for p in self.texts]
            for b, i in enumerate(self.byte_ids):
                self._raw[i] = bytes([b])
        text = b"".join(map(self._raw.__getitem__, ids.tolist() if isinstance(ids, np.ndarray) else ids)).decode("utf-8", "replace")
        return text[1:] if text.startswith(" ") else text

    # ------------------------------------------------------------ chunks

    def cuts(self, text: str) -> list[int]:
        """Safe cuts inside a marked text."""
        of = self.kinds(text)
        return (np.flatnonzero(~self._sides[1][of[:-1], of[1:]]) + 1).tolist()

    def _letters(self) -> list[str]:
        return sorted(set("".join(self.inner)))

    def kinds(self, text: str) -> np.ndarray:
        """A number for each character that stands beside another in some piece; 0 for all others."""
        if self._sides is None:
            kinds = {c: k for k, c in enumerate(self._letters(), 1)}
            kind, beside = np.zeros(max(map(ord, kinds), default=0) + 2, np.intp), np.zeros((len(kinds) + 1,) * 2, bool)
            kind[[ord(c) for c in kinds]] = list(kinds.values())
            for x, y in self.inner:
                beside[kinds[x], kinds[y]] = True
            self._sides = kind, beside
        kind = self._sides[0]
        return kind[np.minimum(np.frombuffer(text.encode("utf-32-le"), np.uint32), len(kind) - 1)]

    def split(self, text: str) -> list[str]:
        """A marked text between its safe cuts."""
        at = self.cuts(text)
        return [text[a:b] for a, b in zip([0, *at], [*at, len(text)], strict=True)] if text else []

    def transfer(self, before: str, body: str, after: str) -> dict[tuple[int, int], dict[tuple[int, int], float]]:
        """The matrix of a chunk: boundary state on the left -> boundary state on the right -> weight.

        A state is (characters that the piece over the border reaches into what follows, that piece's id); (0, -1) at
        safe cuts and at the ends of the text. States without an entry weigh -inf."""
        text, n, pre = body + after, len(body), len(before)
        entries = {FREE} if not before or self._cut_here(before[-1:], body[:1]) else set()
        if not entries:
            joint = before + text
            for a in range(self.longest):
                for j in range(max(0, pre + a - self.longest), pre):
                    piece = joint[j : pre + a]
                    if piece and (t := self.vocab.get(piece)) is not None:
                        entries.add((a, t))
                if a == 0 and before and before[-1] not in self.vocab:
                    entries.add((0, -2))
        stops = self.cuts(text)
        out = {}
        tails: dict[int, dict] = {}
        for a, t in entries:
            stop = next((c for c in stops if c >= a), None)
            if stop is not None and stop < n:
                weight = self.solve(text[:stop], a, t)[0][stop]
                if stop not in tails:
                    tails[stop] = self._tail(text, n, stops)
                row = {s: weight + w for s, w in tails[stop].items()} if weight > float("-inf") else {}
            else:
                row = self._exits(text, a, t, n)
            out[a, t] = row
        return out

    def _cut_here(self, left: str, right: str) -> bool:
        return not left or not right or left + right not in self.inner

    def _tail(self, text: str, n: int, stops: list[int]) -> dict:
        """From the first safe cut on: unit weights add up; only what follows the last cut before the end has a choice."""
        last = [c for c in stops if c < n][-1]
        inner = 0.0
        if not self.merges:
            first = stops[0]
            for a, b in pairwise([c for c in stops if first <= c <= last]):
                inner += self.solve(text[a:b])[0][b - a]
        return {(s[0], s[1]): w + inner for s, w in self._exits(text, last, -1, n).items()}

    def _exits(self, text: str, a: int, t: int, n: int) -> dict:
        free = n == len(text) or self._cut_here(text[n - 1 : n], text[n : n + 1])
        if a >= n and a > 0:
            return {FREE if a == n and free else (a - n, t): 0.0}
        stop = next((c for c in self.cuts(text) if c >= n), len(text))
        weight, start, piece = self.solve(text[:stop], a, t, n)
        out = {}
        for i in range(n, min(stop, n + self.longest) + 1):
            if weight[i] > float("-inf") and (start[i] < n or i == n == a):
                state = FREE if i == n and free else (i - n, piece[i])
                out[state] = max(out.get(state, float("-inf")), weight[i])
        return out

    def traced(self, body: str, after: str, left: tuple[int, int], right: tuple[int, int]) -> np.ndarray:
        """Ids of the pieces that start in this chunk, between its two boundary states."""
        text, stop = body + after, len(body) + right[0]
        if left[0] >= stop:
            return np.zeros(0, np.int32)
        inner = [c for c in self.cuts(text) if left[0] < c < len(body)]
        if not inner:
            return self._traced(text[:stop], left, right, len(body))
        head = self._traced(text[: inner[0]], left, FREE, inner[0])
        mid = self._plain(text[inner[0] : inner[-1]])
        return np.concatenate([head, mid, self._traced(text[inner[-1] : stop], FREE, right, len(body) - inner[-1])])

    def _traced(self, text, left, right, end):
        _, start, piece = self.solve(text, left[0], left[1], end)
        return np.array(self.trace(text, start, piece, left[0], len(text)), np.int32)


def combine(matrices: list[dict], first: tuple[int, int] = FREE, last: tuple[int, int] = FREE) -> list[tuple[int, int]]:
    """States at all borders of the best path through a row of transfer matrices, between its outer states."""
    best, back = {first: 0.0}, []
    for m in matrices:
        step: dict = {}
        for s, w in best.items():
            for to, more in m.get(s, {}).items():
                if to not in step or w + more > step[to][0]:
                    step[to] = (w + more, s)
        back.append({k: v[1] for k, v in step.items()})
        best = {k: v[0] for k, v in step.items()}
    state, states = last, [last]
    for b in reversed(back):
        state = b[state]
        states.append(state)
    return states[::-1]


def product(left: dict, right: dict) -> dict:
    """The (max, +) product of two transfer matrices; associative, so any order of combining will do."""
    out: dict = {}
    for s, row in left.items():
        new: dict = {}
        for mid, w in row.items():
            for to, more in right.get(mid, {}).items():
                new[to] = max(new.get(to, float("-inf")), w + more)
        out[s] = new
    return out


def _flat(matrix: dict) -> list[list]:
    """A matrix as five lists: left state, right state, weight."""
    rows = [(a, t, b, u, w) for (a, t), to in matrix.items() for (b, u), w in to.items()]
    return [list(x) for x in zip(*rows, strict=True)] or [[]] * 5


def _matrix(a, t, b, u, w) -> dict:
    out: dict = {}
    for i in range(len(a)):
        out.setdefault((a[i], t[i]), {})[b[i], u[i]] = w[i]
    return out


MATRIX = "row string, part int, a array<int>, t array<int>, b array<int>, u array<int>, w array<double>"
BORDERS = "row string, part int, a int, t int, b int, u int"


def border_states(tables: DataFrame, fan: int = FAN) -> DataFrame:
    """row, part, a, t, b, u: the states left and right of each chunk on the best path, from the chunks' matrices (row,
    part, a, t, b, u, w). Products go up a tree of `fan` children a node, states down again; repeated rows count once."""
    import pandas as pd

    def node(pdf):
        pdf = pdf.sort_values("part").drop_duplicates("part")
        return pdf.part.to_numpy(), [_matrix(*x) for x in zip(pdf.a, pdf.t, pdf.b, pdf.u, pdf.w, strict=True)]

    def up(key, pdf):
        _, matrices = node(pdf)
        return pd.DataFrame([[key[0], key[1], *_flat(reduce(product, matrices))]], columns=["row", "part", *"atbuw"])

    def down(key, pdf):
        part, matrices = node(pdf)
        outer = pdf.iloc[0]
        states = combine(matrices, (outer.left_a, outer.left_t), (outer.right_a, outer.right_t))
        return pd.DataFrame({"row": key[0], "part": part, "a": [s[0] for s in states[:-1]], "t": [s[1] for s in states[:-1]], "b": [s[0] for s in states[1:]], "u": [s[1] for s in states[1:]]})

    above = (F.col("part") / fan).cast("int")
    levels, widest = [settle(tables, "piece-matrices")], tables.agg(F.max("part")).first()[0] or 0
    while widest >= fan:
        levels.append(settle(levels[-1].groupBy("row", above.alias("part")).applyInPandas(up, MATRIX), "piece-products"))
        widest //= fan
    free = [F.lit(x).alias(f"{side}_{c}") for side in ("left", "right") for c, x in zip("at", FREE, strict=True)]
    outer = levels[-1].select("row", above.alias("node"), *free).distinct()
    for level in reversed(levels):
        inner = level.withColumn("node", above).join(outer, ["row", "node"])
        states = settle(inner.groupBy("row", "node").applyInPandas(down, BORDERS), "piece-states")
        outer = states.select("row", F.col("part").alias("node"), *[F.col(c).alias(n) for c, n in zip("atbu", ("left_a", "left_t", "right_a", "right_t"), strict=True)])
    return states


def encoded(docs: DataFrame, model: Pieces, key: str = "doc_id", giant: int = GIANT, chunk: int = CHUNK) -> DataFrame:
    """`key` (long), ids (null for a null text) of every row. Texts above `giant` characters go chunk by chunk; where the
    mark's own character stands in them, which becomes bytes and which nothing merges across, they are cut there first."""
    spark = docs.sparkSession
    ship(spark)
    shared = spark.sparkContext.broadcast(model)
    rows = docs.select(F.col(key).cast("long").alias("key"), "text")
    long_ = F.length("text") > giant

    def whole(batches):
        own = shared.value
        for batch in batches:
            for a, b in slabs(pc.fill_null(pc.binary_length(batch.column(1)), 0).to_numpy(zero_copy_only=False)):
                part = batch.slice(a, b - a)
                yield pa.RecordBatch.from_arrays([part.column(0), own.encode_rows(part.column(1))], ["key", "ids"])

    short = rows.where(F.col("text").isNull() | ~long_).mapInArrow(lean(whole), "key long, ids array<int>")
    near = model.longest
    named = F.sha2(F.concat(F.coalesce(F.col("key").cast("string"), F.lit("-")), F.lit(":"), F.col("text")), 256)
    spans = rows.where(long_).select(named.alias("row"), "key", F.posexplode(F.split("text", MARK, -1)).alias("seg", "m"))
    spans = spans.withColumn("m", F.concat(F.when(F.col("seg") == 0, F.lit(MARK)).otherwise(""), F.translate("m", " ", MARK)))
    cut = spans.where("m <> ''").withColumn("part", F.explode(F.sequence(F.lit(0), F.floor((F.length("m") - 1) / chunk).cast("int"))))
    before = F.when(F.col("part") > 0, F.expr(f"substring(m, part * {chunk} + 1 - {near}, {near})")).otherwise("")
    body, after = F.expr(f"substring(m, part * {chunk} + 1, {chunk})"), F.expr(f"substring(m, (part + 1) * {chunk} + 1, {near})")
    cut = cut.select("row", "key", "seg", "part", before.alias("before"), body.alias("body"), after.alias("after"))
    chunks = settle(cut.repartition("row", "seg", "part"), "piece-chunks").withColumn("span", F.concat_ws("#", "row", "seg"))

    def matrices(batches):
        own = shared.value
        for batch in batches:
            for row, part, left, inner, right in zip(*(batch.column(i).to_pylist() for i in range(5)), strict=True):
                a, t, b, u, w = _flat(own.transfer(left, inner, right))
                yield pa.RecordBatch.from_arrays([pa.array([row]), pa.array([part], pa.int32()), *(pa.array([list(map(int, x))], pa.list_(pa.int32())) for x in (a, t, b, u)), pa.array([w], pa.list_(pa.float64()))], ["row", "part", "a", "t", "b", "u", "w"])

    def traced(batches):
        own = shared.value
        for batch in batches:
            cols = [batch.column(i).to_pylist() for i in range(4, 10)]
            ids = [own.traced(inner, right, (a, t), (b, u)) for inner, right, a, t, b, u in zip(*cols, strict=True)]
            yield pa.RecordBatch.from_arrays([*batch.columns[:4], pa.array(ids, pa.list_(pa.int32()))], ["row", "key", "seg", "part", "ids"])

    states = border_states(chunks.select(F.col("span").alias("row"), "part", "before", "body", "after").mapInArrow(lean(matrices), MATRIX)).withColumnRenamed("row", "span")
    held = chunks.join(states, ["span", "part"]).select("row", "key", "seg", "part", "body", "after", "a", "t", "b", "u")
    parts = held.mapInArrow(lean(traced), "row string, key long, seg int, part int, ids array<int>")
    empty = spans.where("m = ''").select("row", "key", F.col("seg"), F.lit(0).alias("part"), F.array().cast("array<int>").alias("ids"))
    mark = F.array(*[F.lit(model.byte_ids[b]) for b in MARK.encode()])
    ids = F.when((F.col("seg") > 0) & (F.col("part") == 0), F.concat(mark, "ids")).otherwise(F.col("ids"))
    parts = parts.unionByName(empty).select("row", "key", F.struct("seg", "part", ids.alias("ids")).alias("x"), ((F.col("seg") == 0) & (F.col("part") == 0)).cast("int").alias("first"))
    # repeated rows have equal chunks: each comes as often as its first chunk
    joined = parts.groupBy("row", "key").agg(F.array_sort(F.collect_list("x")).alias("x"), F.sum("first").alias("times"))
    fresh = F.filter("x", lambda s, i: (i == 0) | (F.get("x", i - 1)["part"] != s["part"]) | (F.get("x", i - 1)["seg"] != s["seg"]))
    once = joined.select("key", F.flatten(F.transform(fresh, lambda s: s["ids"])).alias("ids"), F.explode(F.sequence(F.lit(1), "times")).alias("_nth"))
    return short.unionByName(once.select("key", "ids")).withColumnRenamed("key", key)


def decoded(tokens: DataFrame, model: Pieces, key: str = "doc_id") -> DataFrame:
    """`key`, text of every row of ids (null stays null)."""
    ship(tokens.sparkSession)
    shared = tokens.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        own = shared.value
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([own.decode(x.values.to_numpy()) if x.is_valid else None for x in batch.column(1)], pa.string())], [key, "text"])

    return tokens.select(key, "ids").mapInArrow(lean(run), f"{key} long, text string")


def op9_pieces(spark, sf_dir, model_file: str = MODEL):
    """doc_id, n_pieces, ids_sha256 (of the ids as 32-bit numbers), decoded_sha256 (of the text decoded from them)."""
    import hashlib

    model = Pieces.load(model_file)
    ship(spark)
    shared = spark.sparkContext.broadcast(model)

    def digest(batches):
        own = shared.value
        for batch in batches:
            cells = [x.values.to_numpy() if x.is_valid else None for x in batch.column(1)]
            hexes = [None if x is None else hashlib.sha256(np.ascontiguousarray(x, np.int32).tobytes()).hexdigest() for x in cells]
            texts = [None if x is None else hashlib.sha256(own.decode(x).encode()).hexdigest() for x in cells]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([None if x is None else len(x) for x in cells], pa.int64()), pa.array(hexes, pa.string()), pa.array(texts, pa.string())], ["doc_id", "n_pieces", "ids_sha256", "decoded_sha256"])

    return encoded(table(spark, sf_dir, "documents"), model).mapInArrow(lean(digest), "doc_id long, n_pieces long, ids_sha256 string, decoded_sha256 string")

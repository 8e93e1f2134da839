"""Language identification by cross-parsing: the language whose text explains a document in the fewest phrases.

A suffix automaton of some labelled text of each language recognises every substring of it. A document is parsed
greedily into longest matches. How many phrases a text needs depends on how much text taught the language, so counts are
normalised: they are divided by the phrases per character that the language's automata need for text of its own that
they were not taught (each quarter of the sample is parsed by an automaton of the other three). The language with the
fewest normalised phrases wins. The automata are made complete: a transition that does not exist goes to where a fresh
phrase starting with that character leads, and is marked, so that a parse is one lookup per character and counting the
marks counts the phrases. Many documents are parsed in lockstep.

Characters are folded first: letters to lower-case classes, everything else to one blank class, runs of blanks to one.
Long texts are parsed in pieces side by side, and then each piece again from the state that the one before ends in, up to
where both parses agree, so the count is that of the whole text. Null texts and texts without a letter are `und` with
score 0. Ties go to the language first by name. Null ids and repeated rows are scored like others, row by row; rows with
a null id or lang teach nothing, and texts that give the same sample teach once.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from catflow.llm.common import fold, lean, ship, slabs, table, utf8_column

PIECE = 1024
BLANK, OTHER, FIRST = 0, 1, 2
TOP, FOLDS = 0x110000, 4


def suffix_automaton(seq: list[int]) -> list[dict[int, int]]:
    """Transitions of the minimal automaton that recognises exactly the substrings of `seq`; state 0 is the start."""
    nxt: list[dict[int, int]] = [{}]
    link, length, last = [-1], [0], 0
    for c in seq:
        cur = len(nxt)
        nxt.append({})
        length.append(length[last] + 1)
        link.append(0)
        p = last
        while p >= 0 and c not in nxt[p]:
            nxt[p][c] = cur
            p = link[p]
        if p >= 0:
            q = nxt[p][c]
            if length[p] + 1 == length[q]:
                link[cur] = q
            else:
                clone = len(nxt)
                nxt.append(dict(nxt[q]))
                length.append(length[p] + 1)
                link.append(link[q])
                while p >= 0 and nxt[p].get(c) == q:
                    nxt[p][c] = clone
                    p = link[p]
                link[q] = link[cur] = clone
        last = cur
    return nxt


def packed_rows(rows: list[dict[int, int]], width: int, probes: int = 12) -> tuple[list[int], np.ndarray, np.ndarray]:
    """Sparse rows laid over one another, each with a base of its own: entry c of the row at base b is to[b + c] where
    owner[b + c] is b. Longer rows come first; one that doesn't fit in some free places goes to the end. The first row's
    base is 0."""
    taken, used, base = bytearray(3 * width), {0}, [0] * len(rows)
    for c in rows[0] if rows else ():
        taken[c] = 1
    end = free = 2 * width
    for s in sorted(range(1, len(rows)), key=lambda i: -len(rows[i])):
        cs = sorted(rows[s]) or [0]
        if end + 2 * width > len(taken):
            taken.extend(bytes(len(taken) + 2 * width))
        at = free = taken.find(0, free)
        for _ in range(probes):
            if at >= end or (at - cs[0] not in used and not any(taken[at - cs[0] + c] for c in cs)):
                break
            at = taken.find(0, at + 1)
        else:
            at = end
        while at - cs[0] in used or any(taken[at - cs[0] + c] for c in cs):
            at += 1
        base[s] = at - cs[0]
        used.add(base[s])
        for c in rows[s]:
            taken[base[s] + c] = 1
        end = max(end, base[s] + cs[-1] + 1)
    owner, to = np.full(end + 2 * width, -1, np.int32), np.zeros(end + 2 * width, np.int32)
    at = [base[s] + c for s, row in enumerate(rows) for c in row]
    owner[at] = [base[s] for s, row in enumerate(rows) for _ in row]
    to[at] = [t for row in rows for t in row.values()]
    return base, owner, to


def phrases_of(seq: list[int], automaton: list[dict[int, int]]) -> int:
    """Phrases of one text."""
    state = n = 0
    for c in seq:
        to = automaton[state].get(c)
        if state == 0 or to is None:
            n, to = n + 1, automaton[0].get(c, 0)
        state = to
    return n


@dataclass
class Automaton:
    """One language's steps: next state * 2 + 1 if a phrase ends before this character. The automaton's own transitions
    are packed, and states go by the bases of their rows; all other transitions start a fresh phrase."""

    local: np.ndarray  # the language's own number of each class; OTHER: a letter its sample lacks
    owner: np.ndarray
    to: np.ndarray
    fresh: np.ndarray
    rate: float = 1.0  # phrases per character of text of its own that it was not taught

    @classmethod
    def of(cls, kinds: np.ndarray, classes: int) -> Automaton:
        own = np.unique(kinds[kinds >= FIRST])
        local = np.full(classes, OTHER, np.int32)
        local[BLANK] = BLANK
        local[own] = FIRST + np.arange(len(own))
        auto = suffix_automaton(local[kinds[kinds != OTHER]].tolist())
        base, owner, to = packed_rows([{c: 2 * t + (s == 0) for c, t in row.items()} for s, row in enumerate(auto)], FIRST + len(own))
        base = np.array(base, np.int32)
        to = 2 * base[to >> 1] + (to & 1)
        fresh = np.ones(FIRST + len(own), np.int32)  # an unknown character is a phrase of its own
        for c, t in auto[0].items():
            fresh[c] = 2 * base[t] + 1
        parts, found = np.array_split(local[kinds], FOLDS), 0
        for i, part in enumerate(parts):
            found += phrases_of(part.tolist(), suffix_automaton(np.concatenate([*parts[:i], *parts[i + 1 :]]).tolist()))
        return cls(local, owner, to, fresh, min(1.0, (found + 1) / (len(kinds) + 1)))

    def step(self, state: np.ndarray, kinds: np.ndarray) -> np.ndarray:
        key = state + kinds
        return np.where(self.owner.take(key) == state, self.to.take(key), self.fresh.take(kinds))


@dataclass
class Languages:
    names: list[str]
    classes: np.ndarray  # of code points: every letter of the samples has its own
    letters: np.ndarray  # which code points are letters
    automata: list[Automaton]

    def fold(self, raw: bytes) -> np.ndarray:
        return self.classes[np.frombuffer(raw, np.uint32)]

    def normalised(self, counts: np.ndarray) -> np.ndarray:
        """Phrases of texts (one column for each language) in terms of what the languages need for their own."""
        return counts / np.array([a.rate for a in self.automata])


def letter_tables(text: str) -> tuple[np.ndarray, np.ndarray]:
    """Class of every code point: all letters of `text` have their own, upper case joins lower case."""
    low = np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), np.uint32)
    seen, count = np.unique(low, return_counts=True)
    common = [int(c) for c in seen[np.lexsort((seen, -count))] if chr(c).isalpha()]
    letters = np.fromiter((chr(c).isalpha() for c in range(TOP)), bool, TOP)
    table_ = np.where(letters, OTHER, BLANK).astype(np.int32)
    own = {c: FIRST + i for i, c in enumerate(common)}
    for c in common:
        table_[c] = own[c]
        for up in {chr(c).upper(), chr(c).title()}:
            if len(up) == 1:
                table_[ord(up)] = own[c]
    return table_, letters


def squeeze(kinds: np.ndarray) -> np.ndarray:
    """Runs of blanks as one blank."""
    keep = np.ones(len(kinds), bool)
    keep[1:] = (kinds[1:] != BLANK) | (kinds[:-1] != BLANK)
    return kinds[keep]


def learn(samples: dict[str, str]) -> Languages:
    names = sorted(samples)
    classes, letters = letter_tables("".join(samples[n] for n in names))
    kinds = {n: squeeze(classes[np.frombuffer(samples[n].encode("utf-32-le", "surrogatepass"), np.uint32)]) for n in names}
    return Languages(names, classes, letters, [Automaton.of(kinds[n], int(classes.max()) + 1) for n in names])


def phrases(model: Languages, kinds: np.ndarray, starts: np.ndarray, stops: np.ndarray, goes_on: np.ndarray) -> np.ndarray:
    """Phrases that start in each piece kinds[start:stop], one column for each language; a piece that goes on continues
    the parse of the one before it."""
    order = np.argsort(starts - stops, kind="stable")
    size, rank = (stops - starts)[order], np.empty(len(order), np.int64)
    rank[order] = np.arange(len(order))
    active = np.searchsorted(-size, -np.arange(1, int(size.max(initial=0)) + 1), side="right")
    row = np.concatenate([[0], np.cumsum(active)])  # the moves of all pieces' i-th characters stand together
    at = starts[order].copy()
    turned = np.empty(row[-1], kinds.dtype)
    for i, n in enumerate(active.tolist()):
        turned[row[i] : row[i + 1]] = kinds.take(at[:n])
        at[:n] += 1
    out = np.zeros((len(model.names), len(order)), np.int64)
    for k, own in enumerate(model.automata):
        own_kinds, moves = own.local.take(turned), np.empty(len(turned), np.int32)
        state, count = np.zeros(len(order), np.int32), np.zeros(len(order), np.int32)
        for i, n in enumerate(active.tolist()):
            to = own.step(state[:n], own_kinds[row[i] : row[i + 1]])
            moves[row[i] : row[i + 1]] = to
            count[:n] += to & 1
            state[:n] = to >> 1
        out[k, order] = count
        entered, last = np.zeros(len(starts), np.int32), row[np.maximum(stops - starts, 1) - 1] + rank
        while goes_on.any():
            enters = np.where(goes_on, np.concatenate([[0], moves[last[:-1]] >> 1]), 0).astype(np.int32)
            again = np.flatnonzero(enters != entered)
            if not len(again):
                break
            entered[again] = enters[again]
            state, i = enters[again], 0
            while len(again):
                place = row[i] + rank[again]
                to, old = own.step(state, own_kinds[place]), moves[place]
                moves[place] = to
                out[k, again] += (to & 1) - (old & 1)
                more = (to >> 1 != old >> 1) & (i + 1 < (stops - starts)[again])
                state, again, i = (to >> 1)[more], again[more], i + 1
    return out.T


def parse_texts(model: Languages, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Phrases per language and letters of each text (null: none)."""
    raw, offsets = utf8_column(texts)
    total = np.zeros((len(texts), len(model.names)), np.int64)
    letters = np.zeros(len(texts), np.int64)
    for a, b in slabs(np.diff(offsets), 1 << 22):
        wide = [raw[offsets[i] : offsets[i + 1]].tobytes().decode("utf-8", "replace") for i in range(a, b)]
        size = np.array([len(x) for x in wide])
        codes = np.frombuffer("".join(wide).encode("utf-32-le", "surrogatepass"), np.uint32)
        row = np.repeat(np.arange(b - a, dtype=np.int32), size)
        letters[a:b] = np.bincount(row, model.letters[codes], b - a)
        kinds = model.classes[codes]
        keep = np.ones(len(kinds), bool)
        keep[1:] = (kinds[1:] != BLANK) | (kinds[:-1] != BLANK) | (row[1:] != row[:-1])
        kinds, row = kinds[keep], row[keep]
        size = np.bincount(row, minlength=b - a)
        first = np.cumsum(size) - size
        pieces = -(-size // PIECE)
        owner = np.repeat(np.arange(b - a), pieces)
        nth = np.arange(len(owner)) - np.repeat(np.cumsum(pieces) - pieces, pieces)
        starts = first[owner] + nth * PIECE
        stops = np.minimum(starts + PIECE, (first + size)[owner])
        found = phrases(model, kinds, starts, stops, nth > 0)
        for k in range(len(model.names)):
            total[a:b, k] = np.bincount(owner, found[:, k], b - a)
    return total, letters


def train(docs: DataFrame, max_docs: int = 160, max_chars: int = 24_000, max_languages: int = 200) -> Languages:
    """Learn from at most about max_docs texts of each language, picked by the hash of their ids, which give equal shares
    of max_chars characters, each from a place that the hash of its text picks; equal shares of text teach once. More than
    max_languages values of lang are refused."""
    usable = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & F.col("doc_id").isNotNull())
    count = {r["lang"]: r["n"] for r in usable.groupBy("lang").agg(F.count("*").alias("n")).limit(max_languages + 1).collect()}
    if len(count) > max_languages:
        raise ValueError(f"more than {max_languages} languages")
    limit, share = F.lit(0.0), F.lit(0)
    for name, n in count.items():
        limit = F.when(F.col("lang") == name, F.lit(min(1.0, max_docs / n))).otherwise(limit)
        share = F.when(F.col("lang") == name, F.lit(-(-5 * max_chars // (4 * min(n, max_docs))))).otherwise(share)
    draw = F.crc32(F.concat(F.lit("lang:"), F.col("doc_id").cast("string")).cast("binary")) / F.lit(float(1 << 32))
    some = usable.where(draw < limit).select("lang", "text", "doc_id", draw.alias("draw"), share.alias("share"))
    place = F.pmod(F.xxhash64("text"), F.greatest(F.length("text") - F.col("share"), F.lit(0)) + 1) + 1
    rows = some.select("lang", F.col("text").substr(place.cast("int"), F.col("share")).alias("text"), "draw", "doc_id").orderBy("draw", "doc_id", "text").collect()
    samples: dict[str, dict[str, None]] = {}
    for r in rows:
        own = samples.setdefault(r["lang"], {})
        if sum(map(len, own)) < max_chars:
            own[r["text"]] = None
    return learn({k: " ".join(v)[:max_chars] for k, v in samples.items()})


def identify(docs: DataFrame, model: Languages) -> DataFrame:
    """doc_id, lang_pred, score of every row. The score compares the two least counts (1: no doubt)."""
    ship(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(model)  # about a MB a language

    def run(batches):
        own = shared.value
        names = np.array([*own.names, "und"], object)
        for batch in batches:
            total, letters = parse_texts(own, batch.column(1))
            if own.names:
                needed = own.normalised(total)
                best = np.argmin(needed, axis=1)
                ranked = np.sort(needed, axis=1)
                second = ranked[:, 1] if len(own.names) > 1 else 2 * ranked[:, 0] + 1
                sure = 1 - ranked[:, 0] / np.maximum(second, 1)
                score = np.where(letters > 0, 0.5 + 0.5 * np.clip(sure, 0, 1), 0.0)
                pick = np.where(letters > 0, best, len(own.names))
            else:
                score, pick = np.zeros(batch.num_rows), np.zeros(batch.num_rows, int)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(names[pick], pa.string()), pa.array(score, pa.float64())], ["doc_id", "lang_pred", "score"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(lean(run), "doc_id long, lang_pred string, score double")


def op4_language(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    model = train(docs.where(fold("doc_id", 4) != 2))
    return identify(docs, model).select("doc_id", (fold("doc_id", 4) == 2).alias("held_out"), "lang_pred", "score")

"""Toxicity by multiple-instance learning: documents carry labels, sentences get the scores.

A sentence's probability is a logistic function of its words and word beginnings, counted from that of a sentence
without any known word, which is 0; a document is toxic unless every sentence is clean, so its probability is the
noisy-or 1 - (1 - leak) prod(1 - p), with a leak that does not depend on the length. Gradient steps on the document
likelihood teach the sentence weights, which then also tell where the offence stands.

Very long clean texts hold single known words by chance. The clean texts of the sample tell how many such sentences
a text of its length would have: the sentences of a document, most telling word first, count only where they are more
than that number by three standard deviations. Words no clean text holds by chance count at every length.

The weights are learned from a bounded sample of labelled rows: about `max_per_label` documents of each label, whole
and of any length, picked by the hash of their ids and weighted back to the labels' shares. Every whole text is
scored, repeated rows and null ids like others, and each result comes with the sentences found offending. Null and empty
texts, which have no sentence, get the leak. Without a labelled toxic row all scores are those
of an empty vocabulary (near 0).
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from catflow.llm.common import fold, lean, map_batches, settle, ship, table

PUNCTUATION = "".join(chr(c) for c in range(33, 127) if not chr(c).isalnum()) + "«»“”„’‘…–—¿¡"
ENDS = (".", "!", "?", "…")
#: Lengths of the word beginnings that are features beside whole words.
HEADS = (3, 4, 5, 6, 7, 8)
END_MARK = 4096.0
#: Clean sentences by chance are looked for from half of a sentence's level on, as levels come from few documents.
MARGIN = float(np.log(2))
#: Pull of the weights to 0.
SHRINK = 2e-6
#: A text for the fit: its sentences as `known` cuts them, label, weight.
Row = tuple[dict[tuple[int, ...], int], int, float]


def features(token: str) -> list[str]:
    word = token.strip(PUNCTUATION)
    return [word, *(f"{word[:n]}~" for n in HEADS if len(word) >= n)] if word else []


def tokens(text: str) -> list[str]:
    return text.lower().replace("\n", " . ").split()


@dataclass
class SentenceModel:
    bias: float = -7.0
    weights: dict[str, float] = field(default_factory=dict)
    leak: float = -12.0  # log odds of a document that holds nothing known
    levels: dict[str, float] = field(default_factory=dict)  # log of how much oftener toxic documents hold a known word
    chance: np.ndarray = field(default_factory=lambda: np.zeros(0))  # levels of clean sentences with known words, ascending
    clean: int = 1  # how many clean sentences they come from

    def reader(self) -> dict:
        """A dictionary from token to weight, plus END_MARK where a sentence ends; filled as tokens come."""
        weights = self.weights

        class Reader(dict):
            def __missing__(self, token):
                value = sum(weights.get(f, 0.0) for f in features(token)) + (END_MARK if token.endswith(ENDS) else 0.0)
                if len(self) > 400_000:
                    self.clear()
                self[token] = value
                return value

        return Reader()

    def sentences(self, text: str, reader: dict) -> tuple[np.ndarray, np.ndarray]:
        """Probability of each sentence and the number of tokens up to its end."""
        return self._sentences(tokens(text), reader)

    def _sentences(self, toks: list[str], reader: dict) -> tuple[np.ndarray, np.ndarray]:
        if not toks:
            return np.zeros(0), np.zeros(0, int)
        value = np.fromiter(map(reader.__getitem__, toks), float, len(toks))
        ends = value > END_MARK / 2
        value[ends] -= END_MARK
        stops = np.flatnonzero(ends) + 1
        if not len(stops) or stops[-1] != len(toks):
            stops = np.append(stops, len(toks))
        total = np.add.reduceat(value, np.concatenate([[0], stops[:-1]]))
        return -np.expm1(-excess(self.bias, total)), stops

    def score(self, text: str | None, reader: dict) -> float:
        return self.judged(text, reader)[0]

    def judged(self, text: str | None, reader: dict, least: float = 0.5) -> tuple[float, list[dict]]:
        """Score of a text, and the sentences at or above `least` that it comes from, as ranges of tokens."""
        toks = tokens(text or "")
        p, stops = self._sentences(toks, reader)
        some = np.flatnonzero(p > 0)
        starts = np.concatenate([[0], stops[:-1]])
        if len(some):
            level = np.array([max(self.levels.get(f, 0.0) for t in set(toks[starts[i] : stops[i]]) for f in features(t)) for i in some])
            order = np.argsort(-level, kind="stable")
            expected = len(p) * (len(self.chance) - np.searchsorted(self.chance, level[order] - MARGIN)) / self.clean
            some = some[order[np.arange(1, len(some) + 1) > expected + 3 * np.sqrt(expected)]]
        found = [{"first_token": int(starts[i]), "end_token": int(stops[i]), "probability": float(p[i])} for i in np.sort(some) if p[i] >= least]
        return float(-np.expm1(np.log1p(-np.minimum(p[some], 1 - 1e-12)).sum() - np.logaddexp(0, self.leak))), found


def excess(bias: float, total: np.ndarray) -> np.ndarray:
    """-log(1 - p) of sentences by the sums of their weights, above that of a sentence without any known word."""
    return np.maximum(np.logaddexp(0, np.clip(bias + total, -60, 60)) - np.logaddexp(0, bias), 0.0)


def holds(text: str) -> set[str]:
    return {f for t in set(tokens(text)) for f in features(t)}


def telling(held: dict[str, tuple[int, int]], na: int, nb: int, min_docs: int, ratio: float) -> tuple[dict[str, int], set[int]]:
    """Vocabulary with numbers: what toxic documents hold clearly more often than others (held: documents of both).
    A word counts if its split between the labels has a chance (Chernoff's bound) below one over the words tried, so
    that the chance finds of a large vocabulary, which long texts are full of, stay out. The second result numbers the
    words that would count with one more clean document as well; only these get weights (`learn` says why)."""
    least = min(min_docs, max(2, na // 4))
    held = {f: n for f, n in held.items() if n[0] >= least}
    share = na / (na + max(nb, 1))

    def tells(a: int, b: int) -> bool:
        n = a + b
        gap = a * np.log(a / (n * share)) + (b * np.log(b / (n * (1 - share))) if b else 0.0)
        return a / na > ratio * (b + 0.5) / (max(nb, 1) + 1) and gap > np.log(len(held)) + 1e-9

    kept = {f: i for i, f in enumerate(sorted(f for f, n in held.items() if tells(*n)))}
    return kept, {i for f, i in kept.items() if tells(held[f][0], held[f][1] + 1)}


def known(text: str, kept: dict[str, int]) -> dict[tuple[int, ...], int]:
    """The sentences of a text as the numbers of the known words they hold, and how often each of these occurs."""
    found: dict[tuple[int, ...], int] = {}
    numbers: dict[str, list[int]] = {}
    own: list[int] = []
    for t in [*tokens(text), "."]:
        if t not in numbers:
            numbers[t] = [kept[f] for f in features(t) if f in kept]
        own += numbers[t]
        if t.endswith(ENDS):
            key = tuple(sorted(own))
            found[key] = found.get(key, 0) + 1
            own = []
    return found


def descend(rows: list[Row], kept: dict[str, int], rounds: int) -> SentenceModel:
    """Gradient steps on the likelihood of the labels."""
    sizes = [(len(s), n, d) for d, (own, _, _) in enumerate(rows) for s, n in own.items() if s]
    cols = np.array([c for own, _, _ in rows for s in own for c in s], int)
    size, times, sent_doc = (np.array([x[i] for x in sizes], int) for i in range(3))
    sents = np.repeat(np.arange(len(size)), size)
    label = np.array([x[1] for x in rows], float)
    weight = np.array([x[2] for x in rows], float)
    weight /= weight.sum()
    n = len(kept)
    at = np.concatenate([np.full(n, 0.5), [-6.0, -6.0]])  # weights, bias, leak
    mean, square = np.zeros(n + 2), np.zeros(n + 2)
    for step in range(1, rounds + 1):
        w, b, leak = at[:n], at[n], at[n + 1]
        total = np.bincount(sents, w[cols], len(size))
        p = np.where(total > 0, 1 / (1 + np.exp(-np.clip(b + total, -60, 60))), 0.0)
        p0, p_leak = 1 / (1 + np.exp(-b)), 1 / (1 + np.exp(-leak))
        log_clean = -np.bincount(sent_doc, times * excess(b, total), len(rows)) - np.logaddexp(0, leak)
        toxicity = np.maximum(-np.expm1(log_clean), 1e-9)
        pull = weight * np.where(label > 0, -(1 - toxicity) / toxicity, 1.0)
        each = pull[sent_doc] * times
        gradient = np.concatenate([np.bincount(cols, (each * p)[sents], n) + SHRINK * w, [(each * np.where(total > 0, p - p0, 0.0)).sum(), pull.sum() * p_leak]])
        mean, square = 0.9 * mean + 0.1 * gradient, 0.999 * square + 0.001 * gradient**2
        at = at - 0.1 * (mean / (1 - 0.9**step)) / (np.sqrt(square / (1 - 0.999**step)) + 1e-10)
        at[n:] = np.clip(at[n:], -14, 4)
    return SentenceModel(float(at[n]), {f: float(at[i]) for f, i in kept.items() if abs(at[i]) > 1e-3}, float(at[n + 1]))


def learn(rows: list[Row], kept: dict[str, int], firm: set[int], rounds: int = 400) -> SentenceModel:
    """The fitted model with its levels. A clean sentence's level leaves its own document out of the counts, so words
    that clean texts hold by chance count as what they would be had that text not been seen. A word that is firm without
    a document is kept with it, so these levels miss none."""
    own_words = [({}, y, weight) for _, y, weight in rows]
    for (sentences, _, _), (own, _, _) in zip(rows, own_words, strict=True):
        for s, n in sentences.items():
            part = tuple(c for c in s if c in firm)
            own[part] = own.get(part, 0) + n
    model = descend(own_words, kept, rounds)
    model.weights = {f: w for f, w in model.weights.items() if kept[f] in firm}
    count, sure = np.zeros((2, len(kept))), [sum(bool(y) == k for _, y, _ in rows) for k in (False, True)]
    for own, y, _ in rows:
        count[int(bool(y)), list({c for s in own for c in s})] += 1

    def level(less: int) -> np.ndarray:
        return np.log((count[1] + 0.5) / (sure[1] + 1)) - np.log((np.maximum(count[0] - less, 0) + 0.5) / (sure[0] + 1))

    full = np.maximum(level(0), 0)
    model.levels = {f: float(full[i]) for f, i in kept.items() if i in firm}
    without = level(1)
    chance = [without[list(s)].max() for own, y, _ in rows if not y for s, n in own.items() if s for _ in range(n)]
    model.chance = np.sort(np.array(chance, float))
    model.clean = max(1, sum(sum(own.values()) for own, y, _ in rows if not y))
    return model


def fit(rows: list[tuple[str, int, float]], min_docs: int = 5, ratio: float = 2.0, rounds: int = 400) -> SentenceModel:
    """rows: (text, label, weight)."""
    count = [sum(1 for x in rows if bool(x[1]) == y) for y in (True, False)]
    if not count[0]:
        return SentenceModel(-12.0)
    held: dict[str, tuple[int, int]] = {}
    for text, y, _ in rows:
        for f in holds(text):
            a, b = held.get(f, (0, 0))
            held[f] = (a + 1, b) if y else (a, b + 1)
    kept, firm = telling(held, *count, min_docs, ratio)
    return learn([(known(text, kept), y, weight) for text, y, weight in rows], kept, firm, rounds)


def train(docs: DataFrame, labels: DataFrame, label: str = "toxic", max_per_label: int = 2500, min_docs: int = 5, ratio: float = 2.0) -> SentenceModel:
    """Fit on a bounded sample of the rows of `labels` (doc_id, label), whole texts of any length. Workers count words
    and cut sentences; only the known words and the sentences that hold some reach the driver."""
    truth = labels.where(F.col(label).isNotNull() & F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.max(label).cast("int").alias("y"))
    count = {r["y"]: r["n"] for r in truth.groupBy("y").agg(F.count("*").alias("n")).collect() if r["y"] in (0, 1)}
    share = {y: min(1.0, max_per_label / n) for y, n in count.items()}
    if not share:
        return SentenceModel(-12.0)
    draw = F.crc32(F.concat(F.lit("draw:"), F.col("doc_id").cast("string")).cast("binary")) / F.lit(float(1 << 32))
    limit = F.lit(0.0)
    for y, s in share.items():
        limit = F.when(F.col("y") == y, F.lit(s)).otherwise(limit)
    picked = truth.where(draw < limit)  # about max_per_label rows a label, so it can be broadcast
    rows = settle(docs.where(F.col("text").isNotNull()).select("doc_id", "text").join(F.broadcast(picked), "doc_id").select("text", "y"), "toxicity-sample")

    def count_words(batch):
        held: dict[str, list[int]] = {"": [0, 0]}  # the empty word counts documents
        for text, y in zip(batch.column(0), batch.column(1).to_pylist(), strict=True):
            for f in ("", *holds(text.as_py())):
                held.setdefault(f, [0, 0])[1 - y] += 1
        yield pa.RecordBatch.from_arrays([pa.array(list(held)), *(pa.array([n[i] for n in held.values()], pa.int64()) for i in range(2))], ["f", "a", "b"])

    words = map_batches(rows, count_words, "f string, a long, b long").groupBy("f").agg(F.sum("a").alias("a"), F.sum("b").alias("b"))
    held = {r["f"]: (r["a"], r["b"]) for r in words.where((F.col("f") == "") | (F.col("a") >= min(min_docs, 2))).collect()}
    na, nb = held.pop("", (0, 0))
    if not na:
        return SentenceModel(-12.0)
    kept, firm = telling(held, na, nb, min_docs, ratio)
    shared = docs.sparkSession.sparkContext.broadcast(kept)

    def cut(batch):
        own = shared.value
        for text, y in zip(batch.column(0), batch.column(1).to_pylist(), strict=True):
            found = known(text.as_py(), own)
            yield pa.RecordBatch.from_arrays([pa.array([y], pa.int32()), pa.array([list(map(list, found))], pa.list_(pa.list_(pa.int32()))), pa.array([list(found.values())], pa.list_(pa.int64()))], ["y", "sentences", "times"])

    got = [(dict(sorted(zip(map(tuple, r["sentences"]), r["times"], strict=True))), r["y"], 1 / share[r["y"]]) for r in map_batches(rows, cut, "y int, sentences array<array<int>>, times array<long>").collect()]
    return learn(sorted(got, key=lambda x: (x[1], list(x[0].items()))), kept, firm)


SENTENCES = pa.list_(pa.struct([("first_token", pa.int32()), ("end_token", pa.int32()), ("probability", pa.float64())]))


def score(docs: DataFrame, model: SentenceModel) -> DataFrame:
    """doc_id, score (0 to 1) and offending sentences (ranges of tokens as `tokens` cuts them) of every row."""

    def run(batches):
        reader = model.reader()
        for batch in batches:
            scores, found = zip(*(model.judged(x.as_py(), reader) for x in batch.column(1)), strict=True) if batch.num_rows else ([], [])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(scores, pa.float64()), pa.array(found, SENTENCES)], ["doc_id", "score", "offending"])

    ship(docs.sparkSession)
    schema = "doc_id long, score double, offending array<struct<first_token: int, end_token: int, probability: double>>"
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(lean(run), schema)


def keep_clean(docs: DataFrame, model: SentenceModel, least: float = 0.5) -> DataFrame:
    """The rows of `docs` whose score is below `least`, with all their columns."""
    place = docs.columns.index("text")

    def run(batches):
        reader = model.reader()
        for batch in batches:
            yield batch.filter(pa.array([model.score(x.as_py(), reader) < least for x in batch.column(place)], pa.bool_()))

    ship(docs.sparkSession)
    return docs.mapInArrow(lean(run), docs.schema)


def offending(docs: DataFrame, model: SentenceModel) -> DataFrame:
    """doc_id, first_token, end_token, probability of each offending sentence."""
    return score(docs, model).select("doc_id", F.inline("offending"))


def op3_toxicity(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    model = train(docs, table(spark, sf_dir, "labels").where(fold("doc_id", 5) != 0))
    return score(docs, model).select("doc_id", (fold("doc_id", 5) == 0).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"), "offending")

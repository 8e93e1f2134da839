"""Each operator against brute force, exact round trips or held-out labels, and on odd rows."""

from __future__ import annotations

import hashlib
import random
import re
import zlib

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from catflow.llm import html_main, inner_product, jaccard, language, lpf_dedup, mixing, pieces, quality, toxicity, transport_stream
from tests.conftest import SF

WORD = re.compile(r"[^\x20\x09-\x0D]+")


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, empty and blank texts, ties, repeated rows, a long text, extra columns with names used inside."""
    rng = random.Random(4)
    passage = " ".join(rng.choice("the of and words longer".split()) + str(rng.randrange(99)) for _ in range(60))
    rows = [(1, passage, "en", "a"), (2, passage, "en", "a"), (2, passage, "en", "a"), (3, None, None, None), (4, "", "en", "b"), (5, "   \n\t ", None, "b"), (None, passage + " tail", "de", None), (6, "é" * 130 + passage, "fr", "c"), (7, "x", "en", "a"), (8, "☃ 123 !!", "en", "a"), (9, "ab" * 40_000, "en", "b"), (10, passage.upper(), "en", "c")]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")
    return df.withColumns({"n_chars": F.length("text").cast("long"), "doc": F.lit("kept"), "key": F.lit(1), "row": F.lit("r"), "size": F.lit(2.5), "label": F.lit(None).cast("string"), "_spans": F.lit("s")})


def rows_of(df, *cols):
    return sorted((tuple(r[c] for c in cols) for r in df.collect()), key=str)


def bounded(lo, hi):
    return lambda x: lo <= x <= hi


# ---------------------------------------------------------------- media


@pytest.mark.parametrize("size", [1, 161, 162, 163, 345, 346, 2921, 2922, 2923, 3084, 50_000])
def test_stream_round_trip(size):
    data = random.Random(size).randbytes(size)
    seen = transport_stream.demultiplex(transport_stream.multiplex(data))
    es = seen["streams"][transport_stream.ES_PID]
    assert es["data"] == data and seen["continuity_errors"] == seen["lost_sync"] == 0
    assert seen["programs"] == {1: {transport_stream.ES_PID: transport_stream.STREAM_TYPE}}
    assert es["pts"].tolist() == [90_000 + 3600 * i for i in range(len(es["pts"]))]
    assert es["random_access"].tolist() == [i % 4 == 0 for i in range(len(es["pts"]))]


def test_stream_damage():
    data = random.Random(1).randbytes(20_000)
    media = transport_stream.multiplex(data)
    p = transport_stream.PACKET
    assert transport_stream.demultiplex(media[: 10 * p] + media[11 * p :])["continuity_errors"] == 1
    again = transport_stream.demultiplex(media[: 10 * p] + media[9 * p :])  # a repeated packet is dropped
    assert again["continuity_errors"] == 0 and again["streams"][transport_stream.ES_PID]["data"] == data
    broken = bytearray(media)
    broken[20] ^= 1  # the program table's CRC fails
    assert transport_stream.demultiplex(bytes(broken))["programs"] == {}
    assert transport_stream.section_crc(media[5:21]) == 0


def test_stream_sync_is_found_again():
    data = random.Random(2).randbytes(12_000)
    media = transport_stream.multiplex(data)
    p = transport_stream.PACKET
    lcs = lambda got: sum(m.size for m in __import__("difflib").SequenceMatcher(None, data, got, autojunk=False).get_matching_blocks())
    for broken in (media[: 5 * p] + b"x" + media[5 * p :], media[: 5 * p + 90] + b"x" + media[5 * p + 90 :], media[: 5 * p] + media[5 * p + 1 :], media[: 9 * p] + b"\x47" * 50 + media[9 * p :], b"junk" * 9 + media):
        seen = transport_stream.demultiplex(broken)
        assert 1 <= seen["lost_sync"] <= 3 and seen["packets"] >= len(media) // p - 2
        assert lcs(seen["streams"][transport_stream.ES_PID]["data"]) >= 12_000 - 2 * p
    bad = bytearray(media)
    bad[7 * p] = 0  # one sync byte: only that packet is lost
    seen = transport_stream.demultiplex(bytes(bad))
    assert (seen["lost_sync"], seen["packets"], seen["continuity_errors"]) == (1, len(media) // p - 1, 1)
    assert transport_stream.demultiplex(b"")["packets"] == transport_stream.demultiplex(b"G" * 50)["packets"] == 0


def test_repeated_tables_are_parsed_once():
    import time

    media = transport_stream.multiplex(random.Random(3).randbytes(3000))
    tables, rest = media[: 2 * transport_stream.PACKET], media[2 * transport_stream.PACKET :]

    def took(n):
        at = time.process_time()
        seen = transport_stream.demultiplex(tables * n + rest)
        assert seen["programs"] == {1: {transport_stream.ES_PID: transport_stream.STREAM_TYPE}}
        return time.process_time() - at

    took(10)
    assert took(8000) < 8 * took(2000) + 0.05


def test_media_query(spark, odd):
    got = transport_stream.media_features(transport_stream.store_text(odd))
    for r, text in zip(got.collect(), [x["text"] or "" for x in odd.collect()], strict=True):
        body = transport_stream.padded(text.encode())
        assert (r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) == (len(text.encode()), len(body), hashlib.sha256(body).hexdigest(), zlib.crc32(body[-16:]))
    for r in got.collect():
        assert [u["random_access"] for u in r["access_units"]] == [i % 4 == 0 for i in range(len(r["access_units"]))]
        assert [(u["pts"], u["start"]) for u in r["access_units"]] == [(90_000 + 3600 * i, i * transport_stream.UNIT) for i in range(-(-r["payload_bytes"] // transport_stream.UNIT))]
    units = transport_stream.access_units(transport_stream.store_text(odd.where("doc_id = 9"))).collect()
    assert len(units) == -(-len(transport_stream.padded(b"ab" * 40_000)) // transport_stream.UNIT)


# ---------------------------------------------------------------- mixing


def test_mixing(spark, odd):
    got = mixing.taken(odd).collect()
    assert len(got) == odd.count()
    per: dict = {}
    for r in got:
        assert 0 <= r["taken"] <= 2 * r["size"] and r["target"] <= 2 * r["source_size"] + 1e-9
        key = (r["source_size"], round(r["target"], 6))
        per[key] = per.get(key, 0) + r["taken"]
    assert sum(per.values()) == pytest.approx(1.5 * sum(r["size"] for r in got), abs=3)
    assert rows_of(mixing.taken(odd), "doc_id", "taken") == rows_of(mixing.taken(odd.repartition(3)), "doc_id", "taken")
    mixed = mixing.mixed_documents(odd)
    assert mixed.columns == odd.columns
    words, texts = {}, [r["text"] or "" for r in odd.collect()]
    for r in mixed.collect():
        assert any(t.startswith(r["text"]) for t in texts)  # white space stays
        words[r["doc_id"]] = words.get(r["doc_id"], 0) + len(WORD.findall(r["text"]))
    want: dict = {}
    for r in got:
        want[r["doc_id"]] = want.get(r["doc_id"], 0) + r["taken"]
    assert words == {k: v for k, v in want.items() if v}


def test_schedule_is_even(spark):
    goal = spark.createDataFrame([("sa", 1000, 3000.0, 3000), ("sb", 1000, 1000.0, 1000), ("sc", 1000, 2000.0, 2000)], "key string, source_size long, target double, take long")
    slots = sorted((r["slot"], r["key"], r["rank"]) for r in mixing.schedule(goal, 10).collect())
    assert {k: sum(1 for s in slots if s[1] == k) for k in ("sa", "sb", "sc")} == {"sa": 300, "sb": 100, "sc": 200}
    for n in (60, 240, 480):
        part = [s[1] for s in slots[:n]]
        assert abs(part.count("sa") - n / 2) <= 4 and abs(part.count("sb") - n / 6) <= 4
    assert [s[2] for s in slots if s[1] == "sa"] == list(range(300))


# ---------------------------------------------------------------- labels and languages


def auc(score, y):
    p, n = score[y == 1], score[y == 0]
    return (p[:, None] > n).mean() + 0.5 * (p[:, None] == n).mean()


def test_toxicity_held_out(spark):
    from catflow.llm.toxicity import op3_toxicity

    got = op3_toxicity(spark, "/root/testdata/sf0.1").join(spark.read.parquet("/root/testdata/sf0.1/labels.parquet"), "doc_id").where("held_out").toPandas()
    assert auc(got.score.to_numpy(), got.toxic.to_numpy()) > 0.95
    assert ((got.predicted == 1) & (got.toxic == 0)).sum() <= 0.02 * len(got)


def test_toxicity_finds_sentences(spark, odd):
    rng = random.Random(2)
    plain = lambda: " ".join(rng.choice("one two three four five six".split()) for _ in range(6)) + ". "
    rows = [(plain() + plain() + ("you grobian there. " if y else "") + plain(), y, 1.0) for y in [0, 1] * 60]
    model = toxicity.fit(rows)
    df = spark.createDataFrame([(1, "all fine. you grobian there. all fine."), (2, "all fine.")], "doc_id long, text string")
    hit = toxicity.offending(df, model).collect()
    assert [(r["doc_id"], r["first_token"], r["end_token"]) for r in hit] == [(1, 2, 5)]
    assert [r["doc_id"] for r in toxicity.keep_clean(df, model).collect()] == [2]
    scores = rows_of(toxicity.score(odd, model), "doc_id", "score")
    assert len(scores) == odd.count() and all(0 <= s <= 1 for _, s in scores)
    assert toxicity.keep_clean(odd, model).columns == odd.columns
    assert toxicity.fit([]).score("anything", toxicity.fit([]).reader()) < 0.01


def test_noisy_or_by_hand(spark):
    """Scores of short texts: one minus the product of what each sentence leaves, written out."""
    import math

    model = toxicity.SentenceModel(-3.0, {"bad": 4.0, "ba~": 0.5, "worse": 2.5, "fine": -1.0}, -6.0, {"bad": 1.0, "worse": 1.0, "fine": 0.0}, np.zeros(0), 1)
    rng = random.Random(1)
    log1p_exp = lambda x: math.log(1 + math.exp(x))
    rows = []
    for i in range(60):
        said = [[rng.choice(["bad", "worse", "fine", "other", "word"]) for _ in range(rng.randrange(1, 6))] for _ in range(rng.randrange(1, 7))]
        left, spans, at = 1.0, [], 0
        for own in said:
            total = sum(model.weights.get(w, 0.0) for w in own)
            p = 1 - math.exp(-max(0.0, log1p_exp(-3.0 + total) - log1p_exp(-3.0)))
            left *= 1 - p
            if p >= 0.5:
                spans.append((at, at + len(own), round(p, 9)))
            at += len(own)
        rows.append((i, " ".join(" ".join(own) + "." for own in said), 1 - left / (1 + math.exp(-6.0)), spans))
    got = {r["doc_id"]: r for r in toxicity.score(spark.createDataFrame([r[:2] for r in rows], "doc_id long, text string"), model).collect()}
    for i, _, want, spans in rows:
        assert got[i]["score"] == pytest.approx(want, abs=1e-9)
        assert [(x["first_token"], x["end_token"], round(x["probability"], 9)) for x in got[i]["offending"]] == spans


def test_language(spark, odd):
    from catflow.llm.language import op4_language

    got = op4_language(spark, SF).join(spark.read.parquet(f"{SF}/documents.parquet"), "doc_id").where("held_out").toPandas()
    assert (got.lang_pred == got.lang).mean() > 0.97
    model = language.learn({"aa": "abab abba", "bb": "cdcd dccd"})
    out = {r["doc_id"]: (r["lang_pred"], r["score"]) for r in language.identify(odd, model).collect()}
    assert out[3] == ("und", 0.0) and out[4] == ("und", 0.0) and out[5] == ("und", 0.0)
    assert out[9][0] == "aa" and all(0 <= s <= 1 for _, s in out.values())


def phrases_slowly(seq, text):
    n = at = 0
    while at < len(seq):
        size = 1
        while at + size < len(seq) and tuple(seq[at : at + size + 1]) in text:
            size += 1
        n, at = n + 1, at + size
    return n


def test_languages_taught_unequally():
    """A language taught with 20 words keeps its own texts beside one taught with 200 times as much, and takes no others."""
    rng = random.Random(14)
    word = lambda letters: "".join(rng.choice(letters) for _ in range(rng.randrange(2, 9)))
    large, small = ([word(x) for _ in range(250)] for x in ("aaeeiinorstlmbdc", "aaeeiouumnprtkgz"))
    say = lambda words, n: " ".join(rng.choice(words) for _ in range(n))
    model = language.learn({"large": say(large, 4000), "small": say(small, 20)})
    for words, k in ((large, 0), (small, 1)):
        total, _ = language.parse_texts(model, pa.array([say(words, 60) for _ in range(40)]))
        assert (np.argmin(model.normalised(total), axis=1) == k).all()


def test_pieces_of_long_texts_count_as_one(monkeypatch):
    rng = random.Random(4)
    model = language.learn({"x": "".join(rng.choice("abc ") for _ in range(4000)), "y": "abc" * 50})
    texts = pa.array(["".join(rng.choice("abc ") for _ in range(n)) for n in (0, 1, 50, 51, 999, 5000)] + ["abc" * 700])
    whole = language.parse_texts(model, texts)[0]
    monkeypatch.setattr(language, "PIECE", 17)
    assert (language.parse_texts(model, texts)[0] == whole).all()


def test_sparse_rows():
    rng = random.Random(5)
    rows = [{c: rng.randrange(99) for c in rng.sample(range(40), rng.choice([0, 1, 1, 1, 2, 5, 30]))} for _ in range(300)]
    base, owner, to = language.packed_rows(rows, 40)
    assert base[0] == 0 and len(set(base)) == len(rows)
    for b, row in zip(base, rows, strict=True):
        assert {c: int(to[b + c]) for c in range(40) if owner[b + c] == b} == row


def test_cross_parsing_is_greedy():
    rng = random.Random(3)
    sample = "".join(rng.choice("abcd ") for _ in range(300))
    model = language.learn({"x": sample})
    kinds = language.squeeze(model.fold(sample.encode("utf-32-le"))).tolist()
    grams = {tuple(kinds[i : i + n]) for n in range(1, 40) for i in range(len(kinds) - n + 1)}
    for _ in range(30):
        text = "".join(rng.choice("abcde ") for _ in range(rng.randint(1, 200)))
        total, _ = language.parse_texts(model, pa.array([text]))
        assert total[0, 0] == phrases_slowly(language.squeeze(model.fold(text.encode("utf-32-le"))).tolist(), grams)


def test_quality(spark, odd):
    from catflow.llm.quality import op5_quality

    got = op5_quality(spark, "/root/testdata/sf0.1").join(spark.read.parquet("/root/testdata/sf0.1/labels.parquet"), "doc_id").where("held_out").toPandas()
    assert auc(got.score.to_numpy(), got.quality.to_numpy()) > 0.98
    empty = quality.fit(np.zeros((0, len(quality.NAMES))), np.zeros(0))
    assert [r["score"] for r in quality.score(odd, empty).collect()] == [0.5] * odd.count()


def features_slowly(text):
    """The features of one text, counted one by one."""
    data = (text or "").encode()
    words, lines = data.split(), [x for x in data.split(b"\n") if x]
    count = lambda chars: sum(data.count(bytes([c])) for c in chars)
    low, up = count(b"abcdefghijklmnopqrstuvwxyz"), count(b"ABCDEFGHIJKLMNOPQRSTUVWXYZ")
    blank = count(b" \t\r\x0b\x0c\n")
    n, total, letters = max(len(words), 1), max(len(data), 1), max(low + up, 1)
    wide = sum(1 for c in data if c > 126 or (c < 32 and c not in b"\t\r\x0b\x0c\n") or c in b"`")
    return [
        np.log1p(len(data)), (total - blank) / n, up / letters, count(b"0123456789") / total, count(b"!?") / n, count(b"#$%&*+=@^_~\\/") / n,
        count(b"|") / n, count(b".:;") / n, count(b",") / n, None if b"-" in data else wide / total, np.log1p(total / max(len(lines), 1)),
        1 - len(set(lines)) / max(len(lines), 1), len(set(words)) / n, max((words.count(w) for w in words), default=0) / n,
        sum(1 for w in words if len(w) < 4) / n, count(b"()[]{}<>\"'") / n,
    ]


def test_quality_features_and_tables():
    rng = random.Random(2)
    texts = [None, "", " \n ", "One, two! (three)", "é☃ ß\n\nx\nx"] + ["".join(rng.choice("aB3!#|.,\n ()é") for _ in range(rng.randrange(300))) for _ in range(60)]
    got = quality.features(pa.array(texts))
    for row, text in zip(got, texts, strict=True):
        for name, a, b in zip(quality.NAMES, row, features_slowly(text), strict=True):
            assert b is None or a == pytest.approx(b, abs=1e-12), (name, text)
    x = got[:, :4]
    model = quality.AdditiveModel([np.array([0.5, 2.0]), np.array([1.0]), np.zeros(0), np.array([0.0])], [np.array([1.0, -2.0, 3.0]), np.array([0.1, 0.2]), np.array([5.0]), np.array([-1.0, 1.0])], [(0, 1, np.arange(6.0).reshape(3, 2))], 0.3)
    for row, margin in zip(x, model.margin(x), strict=True):
        at = [sum(v >= c for c in cuts) for v, cuts in zip(row, model.cuts, strict=True)]
        assert margin == pytest.approx(0.3 + sum(t[i] for t, i in zip(model.tables, at, strict=True)) + model.pairs[0][2][at[0], at[1]])


def test_additive_model_learns_a_pair():
    rng = np.random.default_rng(1)
    x = rng.random((3000, 3))
    y = ((x[:, 0] > 0.5) ^ (x[:, 1] > 0.5)).astype(float)
    model = quality.fit(x, y, n_pairs=1)
    assert model.pairs[0][:2] == (1, 0) and ((model.score(x) > 0.5) == y).mean() > 0.95


# ---------------------------------------------------------------- repeated substrings


def lpf_slowly(t):
    def common(i, j):
        k = 0
        while i + k < len(t) and t[i + k] == t[j + k]:
            k += 1
        return k

    return [max([common(i, j) for j in range(i)], default=0) for i in range(len(t))]


def test_longest_previous_factor():
    rng = random.Random(5)
    for _ in range(60):
        t = bytes(rng.choice(b"ab") for _ in range(rng.randint(0, 40)))
        assert lpf_dedup.longest_previous_factor(t).tolist() == lpf_slowly(t)


def test_windows_by_suffix_order():
    """Windows of many short contexts, as one problem and in blocks of equal windows, against a set of strings."""
    rng = random.Random(8)
    for trial in range(12):
        base = bytes(rng.choice(b"abcd") for _ in range(400))
        rows = []
        for i in range(30):
            x = rng.randrange(250)
            rows.append((rng.randrange(8), 1000 * i, base[x : x + rng.randrange(100, 150)] if rng.random() < 0.8 else bytes(rng.choice(b"ab") for _ in range(120))))
        rows += rows[:3]  # the same places again
        seen: dict = {}
        for doc, at, body in sorted(rows):
            for k in range(len(body) - 99):
                seen.setdefault(body[k : k + 100], (doc, at + k))
        want = {(doc, at + k) for doc, at, body in rows for k in range(len(body) - 99) if seen[body[k : k + 100]] < (doc, at + k)}
        doc, at, body = (list(x) for x in zip(*rows, strict=True))
        size = np.array([len(x) for x in body])
        n, base_ = size - 99, np.cumsum(size) - size
        own = np.repeat(np.arange(len(rows)), n)
        step = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
        factors = lpf_dedup.window_factors(np.frombuffer(b"".join(body), np.uint8), base_[own] + step, np.array(doc)[own], np.array(at)[own] + step)
        assert {(doc[o], at[o] + k) for o, k, f in zip(own, step, factors, strict=True) if f >= 100} == want
        spans = [r for b in lpf_dedup._blocks(body, size, np.array(doc), np.array(at), most=500, block=64) for r in b.to_pylist()]
        assert {(r["doc"], k) for r in spans for k in range(r["a"], r["b"])} == {(d, k + j) for d, k in want for j in range(100)}


def test_one_large_text_of_a_template():
    """A long text of one sentence, with numbers between: its contexts go in batches and its copies are compared."""
    import resource

    body = "".join(f"{i % 977} the same sentence of a template, which is much longer than the least length of a copy, stands here again; " for i in range(80_000))
    batch = pa.RecordBatch.from_arrays([pa.array([7]), pa.array([body])], ["doc", "text"])
    got = {}
    fake = type("D", (), {"select": lambda s, *a: s, "sparkSession": type("S", (), {"sparkContext": type("C", (), {"broadcast": lambda s, x: type("B", (), {"value": x})(), "environment": {}})()})(), "mapInArrow": lambda s, f, schema: got.update(f=f)})()
    lpf_dedup.contexts(fake, np.zeros(0, np.int64))
    before = resource.getrusage(resource.RUSAGE_SELF).ru_maxrss
    rows = [r for b in got["f"](iter([batch])) for r in zip(*(c.to_numpy() for c in b.columns), strict=True)]
    assert resource.getrusage(resource.RUSAGE_SELF).ru_maxrss - before < 1_500_000
    spans = sum(c - (pack >> 18) for _, c, _, pack in rows if pack & 3 == lpf_dedup.SPAN_ROW)
    assert spans > 0.95 * len(body)


def test_repeated_ids_with_other_texts(spark):
    """A range is cut from the rows of an id that have its bytes."""
    rng = random.Random(3)
    one, two = ("".join(rng.choice("abcdefgh ") for _ in range(300)) for _ in range(2))
    docs = spark.createDataFrame([(1, one), (2, one), (2, "short"), (2, two)], "doc_id long, text string")
    got = {r["n_bytes"]: r["n_removed"] for r in lpf_dedup.removals(docs.where("text <> 'x'").repartition(3)).where("doc_id = 2").collect()}
    assert got[5] == 0 and got[300] in (0, 300)


def removals_slowly(rows):
    seen, out = set(), []
    for i, t in sorted(rows, key=lambda r: (r[0] is None, r[0] or 0)):
        b = (t or "").encode()
        gone = np.zeros(len(b), bool)
        for s in range(len(b) - 99):
            if b[s : s + 100] in seen:
                gone[s : s + 100] = True
            seen.add(b[s : s + 100])
        kept = bytes(np.frombuffer(b, np.uint8)[~gone])
        out.append((i, len(b), int(gone.sum()), int((np.diff(np.concatenate([[0], gone.astype(int), [0]])) == 1).sum()), hashlib.sha256(kept).hexdigest()))
    return sorted(out, key=str)


@pytest.mark.parametrize("hot", [False, True])
def test_removals(spark, odd, hot, monkeypatch):
    docs = spark.read.parquet(f"{SF}/documents.parquet").where("doc_id < 150").select("doc_id", "text").unionByName(odd.select((F.col("doc_id") + 1000).alias("doc_id"), "text").dropDuplicates())
    if hot:  # every third chosen string goes the way of very frequent ones
        monkeypatch.setattr(lpf_dedup, "hot_strings", lambda d: np.array([r["h"] for r in lpf_dedup.contexts(d, np.zeros(0, np.int64)).select("h").distinct().where("pmod(h, 3) = 0").collect()]))
    got = rows_of(lpf_dedup.removals(docs.repartition(5)), "doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256")
    assert got == removals_slowly([(r["doc_id"], r["text"]) for r in docs.collect()])


def test_deduplicated_keeps_columns_and_characters(spark, odd):
    out = lpf_dedup.deduplicated(odd)
    assert out.columns == odd.columns and out.count() == odd.count()
    assert {r["doc_id"]: r["text"] for r in out.collect()}[3] is None
    assert {r["doc"] for r in out.collect()} == {"kept"}


# ---------------------------------------------------------------- pages

PAGE = """<html><head><title>t</title><script>var a = "<p>no</p>";</script></head><body><header><h1>Site</h1></header><nav><ul><li><a href=/>Home</a></ul></nav>
<div class="cookie-notice">We use cookies, many of them, for all kinds of reasons that nobody reads.</div>
<div id=content><h2>Head &amp; line</h2><p>First <b>paragraph</b>, with commas, and enough words to be taken for prose by anyone.<p>Second&nbsp;one,
 unclosed, but also long enough, with a <a href=x>link</a> inside of it.<br>More.</p><form>Name <input></form></div>
<div class="comments"><p>I am a reader, and I comment, at some length, on what I have read above.</p></div><aside>Side, bar, text, that is long enough to score.</aside><footer>&copy; foot, er</footer>"""


def test_main_text():
    assert html_main.main_text(PAGE) == "Head & line\n\nFirst paragraph, with commas, and enough words to be taken for prose by anyone.\n\nSecond one, unclosed, but also long enough, with a link inside of it. More."
    assert html_main.main_text(None) == html_main.main_text("") == html_main.main_text("<p></p><br>") == ""
    assert html_main.main_text("<p>cut off <b") == "cut off"
    assert html_main.main_text("<article><p>Text that is &lt;kept&gt; &amp here.</article>") == "Text that is <kept> & here."
    wide = '<div class="layout has-sidebar"><p>An article, in a layout that has a sidebar.</p></div><div class="sidebar">Side, text, here, and more of it.</div>'
    assert html_main.main_text(wide) == "An article, in a layout that has a sidebar."
    assert html_main.main_text('<div class="menu"><p>All there is.</p></div>') == "All there is."
    deep = "<div>" * 3000 + "<p>Deep, but still a paragraph of text.</p>"
    assert html_main.main_text(deep) == "Deep, but still a paragraph of text."


def test_broken_attributes_lose_nothing():
    text = html_main.main_text
    prose = "A paragraph, of prose, that is long enough to be one."
    assert text(f"<div id=main class=it's><p>{prose}</p><p>{prose}</p></div>") == f"{prose}\n\n{prose}"
    assert text("<p title=rock'n>Alpha stands here.</p><p>Beta, that's here.</p><p>Gamma closes.</p>") == "Alpha stands here.\n\nBeta, that's here.\n\nGamma closes."
    assert text(f"<article><p>{prose}</p><div class='side note'><p>{prose}</p></div></article>") == f"{prose}\n\n{prose}"
    assert text("<article><p>1 < 2, 3 <4 and a <- b; x</y></p></article>") == "1 < 2, 3 <4 and a <- b; x"
    assert text('<article><p title="a > b" hidden=">">no</p><p data-x="</p>">yes</p></article>') == "yes"
    assert text('<article><p>Before <button>out<div>out</div></button> after</p><p>Held <label>out</p><p>end</article>') == "Before after\n\nHeld\n\nend"
    assert text("<article>" + "<section>" * 400 + f"<p>{prose}" + "</section>" * 400 + f"<p>{prose}</article><p>{prose}") == f"{prose}\n\n{prose}"


def test_known_articles_in_broken_markup():
    """Pages made of known blocks, dressed in markup that is broken in ways which lose no text."""
    rng = random.Random(12)
    words = "the river, and of stone; light & shade it's \"so\" 5 < 6 né ☃".split(" ")
    for _ in range(400):
        blocks = [" ".join(rng.choice(words) for _ in range(rng.randrange(8, 40))) for _ in range(rng.randrange(2, 9))]
        dress = ["", " class=it's", " title='a > b'", ' data-x="<p>"', " id=a/b", ' x="1"y=\'2\'', " / x = 3 ", ' =odd"', " class='side note'"]
        page = "<!DOCTYPE html><html><head><title>no</title></head><body><!-- <p>no</p> --><nav><a href=/>no, no, no</a></nav>" + rng.choice(["<article>", "<main><div>", "<div class=ad>no, no, no and no</div><div class=post>"])
        for block in blocks:
            body = block.replace("&", "&amp;").replace("<", rng.choice(["&lt;", "<"]))
            inner = body.split(" ")
            at = rng.randrange(len(inner))
            if "<" not in inner[at]:
                inner[at] = rng.choice(["<b{0}>{1}</b>", "<i{0}>{1}", "</u>{1}", "<!-- x -->{1}", "<font{0}>{1}</font>"]).format(rng.choice(dress[:8]), inner[at])
            tag = rng.choice(["p", "p", "section", "blockquote"])
            page += f"<{tag}{rng.choice(dress)}>" + rng.choice([" ", "\n"]).join(inner) + (f"</{tag}>" if tag != "p" or rng.random() < 0.5 else "") + rng.choice(["", "</em>", "<script>if (a < b) '</p>'</script>", "<form><p>no, no</form>"])
        page += rng.choice(["</article>", "</div></main>", "</div>", ""]) + "<footer>no, no</footer>"
        assert html_main.main_text(page) == "\n\n".join(blocks), page


@pytest.mark.parametrize("piece", ['<a b="', "<a b='x ", "<b <", "<!--", "<div>", "</div>", "<li>", "<td><p>", "<a>", "<button>", "<", "&", "<p title=\"x>y", "<script>"])
def test_page_time_is_linear(piece):
    import time

    def best(n):
        source = piece * (n // len(piece))
        runs = []
        for _ in range(3):
            at = time.process_time()
            html_main.main_text(source)
            runs.append(time.process_time() - at)
        return min(runs)

    assert best(240_000) < 8 * best(60_000) + 0.05


def test_main_text_of_odd_tables(spark):
    schema = "page_id long, url string, html string, text string, n_chars long, source string"
    assert html_main.extract(spark.createDataFrame([], schema)).count() == 0
    long_page = "<article>" + "<p>Words, and more words, in a paragraph of some length.</p>" * 10_000 + "</article>"
    rows = [(1, "u", long_page, "kept out", 5, None), (1, "u", long_page, "x", 6, "s"), (None, None, PAGE, None, None, None)]
    got = html_main.extract(spark.createDataFrame(rows, schema)).collect()
    want = "\n\n".join(["Words, and more words, in a paragraph of some length."] * 10_000)
    assert [c for c in got[0].asDict()] == ["page_id", "url", "text", "n_chars"]
    assert [r["text"] for r in got[:2]] == [want] * 2 and got[0]["n_chars"] == len(want)
    assert got[2]["page_id"] is None and got[2]["url"] is None and got[2]["text"].startswith("Head & line")


def test_main_text_of_pages(spark):
    got = html_main.op7_html_main(spark, SF).toPandas()
    assert (got.n_chars > 0).all() and (got.text.str.len() == got.n_chars).all()
    odd_pages = spark.createDataFrame([(1, None, None), (2, "u", ""), (2, "u", PAGE)], "page_id long, url string, html string")
    assert sorted(r["n_chars"] > 0 for r in html_main.extract(odd_pages).collect()) == [False, False, True]


# ---------------------------------------------------------------- near copies


def classes_slowly(rows, k, percent):
    low = {c: c + 32 for c in range(65, 91)}
    sets = {}
    for i, t in rows:
        w = WORD.findall((t or "").translate(low))
        sets.setdefault(i, frozenset(zip(*(w[j:] for j in range(k)), strict=False)) if len(w) >= k else (frozenset([tuple(w)]) if w else frozenset()))
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i in sets:
        for j in sets:
            if i < j and sets[i] and sets[j]:
                x = len(sets[i] & sets[j])
                if 100 * x >= percent * (len(sets[i]) + len(sets[j]) - x):
                    a, b = find(i), find(j)
                    root[max(a, b)] = min(a, b)
    return {i: (len(s), find(i)) for i, s in sets.items()}


def test_rare_first_is_one_order_of_whole_hashes():
    """Shingles whose hashes differ in the last bits only are told apart, and stand in the same order in all documents."""
    base = np.uint64(5) << np.uint64(50)
    h = np.array([2, 1, 2, 1, 2, 3, 1, 3, 2], np.uint64) + base
    row = np.array([0, 0, 0, 0, 0, 1, 1, 1, 1])
    got = jaccard.rare_first(row, h, np.arange(1 << 16) % 7)
    assert got[0].tolist() == [0, 0, 1, 1, 1] and (got[1] - base).tolist() == [1, 2, 1, 2, 3]
    counts = np.zeros(1 << 16, np.int64)
    counts[int(h[0] >> np.uint64(48))] = 9
    assert jaccard.rare_first(np.zeros(2, int), np.array([h[0], np.uint64(1)]), counts)[2].tolist() == [0, 9]


def test_hubs_of_sorted_batches():
    rng = random.Random(6)
    for _ in range(60):
        rows = sorted({(rng.randrange(9), rng.randrange(3), rng.randrange(40)) for _ in range(rng.randrange(30))})
        rows = [(t, p, d, 100 + d) for t, p, d in rows]
        cuts = sorted(rng.randrange(len(rows) + 1) for _ in range(4))
        batches = [pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows[a:b]], pa.int64()) for i in range(4)], jaccard.MEMBERS) for a, b in zip([0, *cuts], [*cuts, len(rows)], strict=True)]
        got = [tuple(r.values()) for b in jaccard._with_hubs(iter(batches)) for r in b.to_pylist()]
        heads = {}
        for r in rows:
            heads.setdefault(r[0], r)
        want = [(*r, heads[r[0]][2], heads[r[0]][3], heads[r[0]][1]) for r in rows if sum(x[0] == r[0] for x in rows) > 1]
        assert sorted(got) == sorted(want)


def test_large_groups_meet_by_a_second_shingle(spark, monkeypatch):
    """Many documents that share their rarest shingles but are linked in pairs only."""
    rng = random.Random(9)
    monkeypatch.setattr(jaccard, "MOST_PAIRS", 0)
    monkeypatch.setattr(jaccard, "counters", lambda docs, words: np.zeros(1 << 16, np.int64))
    rows = []
    for i in range(60):
        own = [f"v{rng.randrange(30)}" for _ in range(rng.randrange(4, 60))]
        rows.append((2 * i, " ".join(["line of all", *own])))
        own[rng.randrange(len(own))] = "z"
        rows.append((2 * i + 1, " ".join(["line of all", *own])))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    for words, percent in ((3, 90), (1, 60)):
        assert {r["doc"]: (r["n"], r["component"]) for r in jaccard.classes(df, words, percent).collect()} == classes_slowly(rows, words, percent)


@pytest.mark.parametrize(("words", "percent"), [(3, 90), (5, 80)])
def test_classes(spark, words, percent):
    rng = random.Random(7)
    base = [f"w{rng.randrange(500)}" for _ in range(150)]
    rows = [(r["doc_id"], r["text"]) for r in spark.read.parquet(f"{SF}/documents.parquet").where("doc_id < 250").collect()]
    for c in range(120):
        text = list(base)
        for _ in range(rng.randint(0, 6)):
            text[rng.randrange(150)] = f"e{rng.randrange(999)}"
        rows.append((5000 + c, " ".join(text)))
    rows += [(9000, None), (9001, ""), (9002, "Hello"), (9003, "hello"), (9004, "hello x"), (9005, " \n"), (9006, "HELLO\tX")]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    assert {r["doc"]: (r["n"], r["component"]) for r in jaccard.classes(df, words, percent).collect()} == classes_slowly(rows, words, percent)


def test_common_shingles_go_by_the_skew_safe_join(spark, monkeypatch):
    rng = random.Random(8)
    base = [f"w{i}" for i in range(100)]
    rows = [(i, " ".join(f"x{i}" if j == i % 100 else w for j, w in enumerate(base))) for i in range(40)] + [(900 + i, f"other text {rng.randrange(9)} {i}") for i in range(9)]
    plain = jaccard.profiles

    def all_common(docs, words, percent, counts):
        return plain(docs, words, percent, counts).withColumn("cold", F.lit(0))

    monkeypatch.setattr(jaccard, "profiles", all_common)
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert {r["doc"]: (r["n"], r["component"]) for r in jaccard.classes(df, 3, 90).collect()} == classes_slowly(rows, 3, 90)


def test_representatives(spark, odd):
    kept = jaccard.representatives(odd)
    assert kept.columns == odd.columns
    assert {1, 3, 4, 5, 7, 8, 9} <= {r["doc_id"] for r in kept.collect()} and 2 not in {r["doc_id"] for r in kept.collect()}


def test_components_of_a_chain(spark):
    links = spark.createDataFrame([(i, i + 1) for i in range(40)] + [(100, 101)], "a long, b long")
    assert {r["node"]: r["label"] for r in jaccard.components(links).collect()} == {**dict.fromkeys(range(41), 0), 100: 100, 101: 100}


# ---------------------------------------------------------------- pieces


@pytest.fixture(scope="module")
def model():
    return pieces.Pieces.load()


def test_pieces_equal_the_library(spark, model):
    import sentencepiece

    texts = [r["text"] for r in spark.read.parquet(f"{SF}/documents.parquet").where("doc_id < 300").collect()]
    lib = sentencepiece.SentencePieceProcessor(model_file=pieces.MODEL).encode(texts)
    for text, ids in zip(texts, lib, strict=True):
        assert model.encode(text).tolist() == ids and model.decode(ids) == text


@pytest.mark.parametrize("text", ["", " ", "  a  b ", "\n\n a", "▁x ▁▁y", "日本語☃😀 é", "a▁", " \n ", "naïve\tx\r\n"])
def test_pieces_round_trip(model, text):
    assert model.decode(model.encode(text)) == text


def test_words_are_solved_once_beside_any_punctuation():
    import sentencepiece

    rng = random.Random(11)
    own, lib = pieces.Pieces.load(), sentencepiece.SentencePieceProcessor(model_file=pieces.MODEL)
    words = ["".join(rng.choice(("th", "on", "er", "ñe", "sch", "que")) for _ in range(5)) for _ in range(300)]
    text = " ".join(w + end for w in words for end in ("", ",", ".", "###", "$$$", ";", "7"))
    assert own.encode(text).tolist() == lib.encode(text) and len(own._memo) < 2 * len(words)


def test_no_piece_stands_across_a_cut(model):
    rng = random.Random(12)
    for own in (model, unigram(rng, 1), unigram(rng, 0)):
        marked = own.marked("".join(rng.choice("abcdxé,.# \n☃7") for _ in range(2000)))
        at = own.cuts(marked)
        assert at and not any(marked[j:i] in own.vocab for c in at for j in range(max(0, c - own.longest), c) for i in range(c + 1, c + own.longest))
        assert "".join(own.split(marked)) == marked and len(own.split(marked)) == len(at) + 1


def test_paths_side_by_side_are_those_one_by_one(model):
    rng = random.Random(13)
    kinds = (("th", "on", "er", "ñe", "▁", "ß"), "abeinorst", "éèêñ'▁a", "日ab☃", "a", (" ",), "▁", ("xq", "\0", "zz"))
    texts = ["".join(rng.choice(k) for _ in range(rng.randint(1, 30))) for k in kinds for _ in range(60)]
    got = model.only_paths(texts)
    want = [model.only_path(x) for x in texts]
    assert all(g is None or np.frombuffer(g, np.int32).tolist() == w for g, w in zip(got, want, strict=True))
    assert sum(g is not None for g in got) > len(texts) / 2


def test_rows_are_encoded_as_one_by_one(model):
    rng = random.Random(14)
    odd = ["", None, " ", "▁", "▁x ▁▁y", "a▁", "日本語☃😀 é", "\0 a\0b", "x" * 5000, "  a  b\n\n", "²." * 9, "the end."]
    rows = odd + [" ".join("".join(rng.choice("abeinorstñ☃.,7▁") for _ in range(rng.randint(1, 12))) for _ in range(30)) for _ in range(40)] + odd
    column = pa.array(["skipped", *rows]).slice(1)
    assert pieces.Pieces.load().encode_rows(column).to_pylist() == [None if x is None else model.encode(x).tolist() for x in rows]
    for own in (unigram(rng, 0), unigram(rng, 1)):
        assert own.encode_rows(column).to_pylist() == [None if x is None else own.encode(x).tolist() for x in rows]


def unigram(rng, inner):
    mark = pieces.MARK
    texts = sorted({mark, *"abcd", *((mark if rng.random() < 0.3 else "") + "".join(rng.choice("abcd" + mark * inner) for _ in range(rng.randint(2, 4))) for _ in range(60))})
    made = pieces.Pieces.make([("", 0.0)] * 256 + [(p, -rng.uniform(1, 8)) for p in texts], list(range(256)), False)
    return made


def test_chunks_give_the_best_path(model):
    rng = random.Random(9)
    for own, letters in ((model, "the ion\nstraé☃"), (model, "theionstra"), (unigram(rng, 1), "abcdx "), (unigram(rng, 0), "abcd x"), (unigram(rng, 0), "abcd")):
        for _ in range(40):
            marked = own.marked("".join(rng.choice(letters) for _ in range(rng.randint(1, 120))))
            size = rng.choice((7, 16, 33))
            parts = [(marked[max(0, i - own.longest) : i], marked[i : i + size], marked[i + size : i + size + own.longest]) for i in range(0, len(marked), size)]
            tables = [own.transfer(*p) for p in parts]
            states = pieces.combine(tables)
            got = np.concatenate([own.traced(b, a, s, t) for (_, b, a), s, t in zip(parts, states, states[1:], strict=False)]).tolist()
            weight = own.solve(marked)[0][-1]
            assert own.merges or sum(own.scores[i] for i in got if i >= 256) == pytest.approx(sum(own.scores[i] for i in own._plain(marked) if i >= 256))
            assert not own.merges or got == own._plain(marked).tolist()
            total = tables[0]
            for m in tables[1:]:
                total = pieces.product(total, m)
            assert total[pieces.FREE][pieces.FREE] == pytest.approx(weight)


def test_states_come_from_a_tree(spark):
    """Borders found by products in a tree are those found from left to right, for rows of many chunks."""
    rng = random.Random(10)
    own, rows, want = unigram(rng, 0), [], set()
    for i, n in enumerate((1, 2, 3, 9, 10, 40)):
        marked = "".join(rng.choice("abcd") for _ in range(6 * n))
        tables = [own.transfer(marked[max(0, k - own.longest) : k], marked[k : k + 6], marked[k + 6 : k + 6 + own.longest]) for k in range(0, len(marked), 6)]
        states = pieces.combine(tables)
        want |= {(f"r{i}", k, *x, *y) for k, (x, y) in enumerate(zip(states, states[1:], strict=False))}
        rows += [(f"r{i}", k, *pieces._flat(m)) for k, m in enumerate(tables)]
    got = pieces.border_states(spark.createDataFrame([*rows, rows[0]], pieces.MATRIX).repartition(3), fan=3).collect()
    assert {tuple(r) for r in got} == want and len(got) == len(want)


def test_giant_texts_in_spark(spark, model, odd):
    docs = odd.select("doc_id", "text").unionByName(spark.createDataFrame([(70, "nospace" * 700), (71, "x▁y " * 900), (74, "▁" * 1500), (75, "▁a" + "b c" * 700 + "▁▁" + "no▁" * 300 + "▁"), (70, "nospace" * 700), (72, "日本語☃" * 300), (73, "   " * 900)], "doc_id long, text string"))
    got = sorted(((r["doc_id"], r["ids"]) for r in pieces.encoded(docs, model, giant=1000, chunk=500).collect()), key=str)
    assert got == sorted(((r["doc_id"], None if r["text"] is None else model.encode(r["text"]).tolist()) for r in docs.collect()), key=str)
    back = pieces.decoded(pieces.encoded(docs, model), model)
    assert rows_of(back, "doc_id", "text") == rows_of(docs, "doc_id", "text")


# ---------------------------------------------------------------- nearest neighbours


def test_search(spark):
    df = spark.read.parquet("/root/testdata/sf0.1/embeddings.parquet")
    v = df.orderBy("vec_id").toPandas()
    x, ids = np.stack(v.embedding).astype(float), v.vec_id.to_numpy()
    q = np.flatnonzero(ids % 20 == 0)
    s = x[q] @ x.T
    s[np.arange(len(q)), q] = -9
    best = ids[np.argsort(-s, axis=1, kind="stable")[:, :20]]
    got = inner_product.search(df).toPandas()
    found = got.groupby("query_id").vec_id.apply(set)
    assert np.mean([len(found[ids[i]] & set(b)) / 20 for i, b in zip(q, best, strict=True)]) >= 0.9
    assert (got.groupby("query_id")["rank"].max() == 20).all()
    for r in got.sample(50, random_state=1).itertuples():
        assert r.score == pytest.approx(x[ids == r.query_id][0] @ x[ids == r.vec_id][0], abs=1e-12)


def test_search_fills_up(spark, monkeypatch):
    """Queries whose buckets are nearly empty still get their k, exactly; several passes give what one does."""
    rng = np.random.default_rng(3)
    x = rng.normal(size=(300, 8))
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>")
    narrow = inner_product.Index(8, float(np.linalg.norm(x, axis=1).max()) * 1.01, width=0.05, probes=1, tables=1, functions=8)
    for again in (4096, 4):
        monkeypatch.setattr(inner_product, "AGAIN", again)
        got = inner_product.search(df, index=narrow).toPandas()
        for q in range(0, 300, 20):
            s = x @ x[q]
            s[q] = -99
            assert got[got.query_id == q].sort_values("rank").vec_id.tolist() == np.argsort(-s, kind="stable")[:20].tolist()


def test_search_takes_few_candidates_where_there_is_structure():
    """On vectors in tight groups the probed buckets hold a small part of the rows and nearly all true neighbours."""
    rng = np.random.default_rng(4)
    centres = rng.normal(size=(40, 16))
    centres /= np.linalg.norm(centres, axis=1)[:, None]
    x = np.repeat(centres, 50, axis=0) + 0.02 * rng.normal(size=(2000, 16))
    index = inner_product.Index(16, float(np.linalg.norm(x, axis=1).max()) * 1.01, width=0.8, probes=80, tables=4, functions=6)
    rows, q = index.buckets(x), x[::50]
    seen = [{i for t in range(4) for i in np.flatnonzero(np.isin(rows[t], v[t]))} for v in index.visits(q).transpose(1, 0, 2)]
    near = [set(np.argsort(-(x @ v))[:20].tolist()) for v in q]
    assert np.mean([len(s) for s in seen]) < 0.2 * len(x) and np.mean([len(s & n) / 20 for s, n in zip(seen, near, strict=True)]) >= 0.9


def test_search_odd_vectors(spark):
    nan, inf = float("nan"), float("inf")
    rows = [(0, [1.0, 0.0]), (1, [3.0, 0.5]), (2, [3.0, -0.5]), (3, None), (4, [0.0, 0.0]), (5, [nan, 1.0]), (6, [inf, 1.0]), (7, [None, 1.0]), (8, [1.0]), (20, [0.0, -2.0]), (None, [1.0, 1.0]), (1, [3.0, 0.5])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = [(r["query_id"], r["rank"], r["vec_id"], r["score"]) for r in inner_product.search(df).orderBy("query_id", "rank").collect()]
    assert got == [(0, 1, 1, 3.0), (0, 2, 2, 3.0), (0, 3, 20, 0.0), (20, 1, 2, 1.0), (20, 2, 0, 0.0), (20, 3, 1, -1.0)]
    assert inner_product.search(df.limit(0)).count() == 0


# ---------------------------------------------------------------- empty tables


def test_empty(spark, odd):
    none, labels = odd.limit(0), spark.createDataFrame([], "doc_id long, quality int, toxic int")
    assert transport_stream.media_features(transport_stream.store_text(none)).count() == 0
    assert mixing.taken(none).count() == 0 and mixing.mixed_documents(none).count() == 0
    assert toxicity.score(none, toxicity.train(none, labels)).count() == 0
    assert language.identify(none, language.train(none)).count() == 0
    assert quality.score(none, quality.train(none, labels)).count() == 0
    assert lpf_dedup.removals(none).count() == 0
    assert jaccard.classes(none).count() == 0
    assert pieces.encoded(none, pieces.Pieces.load()).count() == 0
    assert toxicity.score(odd, toxicity.train(odd, labels)).count() == odd.count()
    assert language.identify(odd, language.train(none)).where("lang_pred <> 'und'").count() == 0

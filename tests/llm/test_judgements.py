import math
import pickle
import random
import zlib
from collections import Counter

import numpy as np
import pytest

from privmargins.llm import decontam, langid, pii, sharding, toxicity
from privmargins.llm.common import read_table


def test_personal_data(spark):
    text = "mail a.b@x.co_y@d.ef or call +1 (269) 555-3296; 4524132264652876, 4524132264652877 at 10.0.0.255 not 10.0.0.256; é GB82 WEST 1234 5698 7654 32."
    schema = "doc_id bigint, text string, spans string"
    docs = spark.createDataFrame([(1, text, "x"), (2, None, None), (None, "", ""), (3, "1.2.3.4.5.6.7.8 +123 4.5.6", "")], schema)
    got = {r["doc_id"]: r for r in pii.find(docs).collect()}
    first = [(s.split(":")[0], text[int(s.split(":")[1]) : int(s.split(":")[2])]) for s in got[1]["spans"].split(",")]
    assert first == [("email", "a.b@x.co"), ("email", "_y@d.ef"), ("phone", "+1 (269) 555-3296"), ("card", "4524132264652876"), ("ip", "10.0.0.255"), ("iban", "GB82 WEST 1234 5698 7654 32")]
    assert (got[1]["n_email"], got[1]["n_ip"], got[1]["n_card"], got[1]["n_phone"], got[1]["n_iban"]) == (2, 1, 1, 1, 1)
    assert got[2]["spans"] == got[None]["spans"] == "" and got[2]["top_score"] == 0
    assert got[3]["n_ip"] == 2
    assert "<email>" in {r["doc_id"]: r["text"] for r in pii.redact(docs).collect()}[1]
    assert pii.find(docs.limit(0)).count() == 0


def test_personal_data_takes_one_pass(spark):
    n = 200_000
    docs = spark.createDataFrame([(1, "a" * n + "@"), (2, "1" * n + "."), (3, "a@" + "b." * n), (4, "+1" + " " * n), (5, "1 " * n)], "doc_id bigint, text string")
    assert pii.find(docs).count() == 5


def test_language_held_out(spark):
    docs = read_table(spark, "/root/testdata/sf0.01", "documents")
    want = {r["doc_id"]: r["lang"] for r in docs.select("doc_id", "lang").collect()}
    got = [r for r in langid.identify(docs).collect() if r["held_out"]]
    assert len(got) > 200 and sum(r["lang_pred"] == want[r["doc_id"]] for r in got) / len(got) > 0.97
    assert all(0 <= r["score"] <= 1 for r in got)


def test_language_edges(spark):
    rows = [(1, "das ist ein haus und der hund", "de", 1), (2, "the house and the dog is here", "en", 1), (3, None, "en", 1), (4, "123 !?", None, 1), (None, "the dog", None, 1), (4, "123 !?", None, 1), (6, "", "fr", 1)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, lang string, score int")
    profiles = langid.Profiles.learn(docs)
    got = {(r["doc_id"], r["lang_pred"]) for r in langid.predict(docs, profiles).collect()}
    assert got >= {(1, "de"), (2, "en"), (3, "und"), (4, "und"), (None, "en"), (6, "und")}
    assert langid.identify(docs.limit(0)).count() == 0
    nothing = langid.Profiles.learn(docs.where("lang is null"))
    assert {r["lang_pred"] for r in langid.predict(docs, nothing).collect()} == {"und"}


def test_language_by_document_vectors(spark, tiny_dir):
    """Every text's own hypervector, bundled gram by gram, against the prototypes."""
    docs = read_table(spark, tiny_dir, "documents")
    profiles, codes, letters = langid.Profiles.learn(docs), langid.letter_codes(), langid.letter_vectors().astype(np.int64)
    texts = [r["text"] for r in docs.limit(40).collect()] + ["", "123", "é", "a" * 50_000]
    size = letters.shape[1]
    for text, (lang, share) in zip(texts, profiles.score(texts, codes), strict=True):
        grams = langid.gram_ids([text], codes)[0].tolist()
        bundle = np.zeros(size, np.int64)
        for gram, n in Counter(grams).items():
            one, rest = np.ones(size, np.int64), gram
            for turn in range(langid.NGRAM):
                one *= np.roll(letters[rest % langid.LETTERS], turn)
                rest //= langid.LETTERS
            bundle += n * one
        if not any(c.isalpha() for c in text):
            assert (lang, share) == ("und", 0.0)
            continue
        cosine = profiles.prototypes @ bundle / math.sqrt(size * len(grams))
        assert profiles.labels[int(cosine.argmax())] == lang
        assert share == pytest.approx(float(1 / np.exp(langid.SHARPNESS * (cosine - cosine.max())).sum()), abs=1e-4)


def test_language_ties_long_texts_and_repeated_rows(spark):
    docs = spark.createDataFrame([(1, "same text", "b"), (2, "same text", "a"), (3, "the dog " * 100_000, "a"), (3, "the dog " * 100_000, "a")], "doc_id bigint, text string, lang string")
    got = langid.predict(docs, langid.Profiles.learn(docs.where("doc_id < 3"))).collect()
    assert len(got) == 4 and {r["lang_pred"] for r in got if r["doc_id"] < 3} == {"a"}
    assert len({tuple(r) for r in got if r["doc_id"] == 3}) == 1


def random_index(rng, n=900, terms=40):
    sizes = rng.integers(0, 6, n)
    place = np.repeat(np.arange(n), sizes)
    term = np.concatenate([rng.choice(terms, s, replace=False) for s in sizes]).astype(np.int64)
    counts = rng.integers(1, 4, len(term))
    weight, strength = rng.random(terms) + 0.5, np.where(np.arange(terms) < 4, 0.8, 0.0)
    vectors = [{int(t): float((1 + np.log(c)) * weight[t]) for t, c in zip(term[place == e], counts[place == e], strict=True)} for e in range(n)]
    return toxicity.Index(np.arange(terms, dtype=np.uint64), weight, strength, (place, term, counts), rng.integers(0, 2, n), np.arange(n) + 1000, 0.1), vectors


def test_nearest_examples_are_exact_and_blocks_stay_closed():
    rng = np.random.default_rng(6)
    index, vectors = random_index(rng)
    place = {d: k for k, d in enumerate(index.ids.tolist())}
    size = lambda v: math.sqrt(sum(w * w for w in v.values()))
    searched = 0
    for _ in range(60):
        term = np.sort(rng.choice(40, 5, replace=False))
        value = index.unit(term, rng.integers(1, 4, 5))
        own = dict(zip(term.tolist(), value.tolist(), strict=True))
        cosines = [(sum(w * v.get(t, 0.0) for t, w in own.items()) / size(v), place[e + 1000]) for e, v in enumerate(vectors) if set(v) & set(own)]
        got = index.nearest(term, value)
        searched += 1
        want = sorted((c for c, _ in cosines), reverse=True)[: toxicity.NEIGHBOURS]
        assert np.allclose([s for s, _ in got], want, atol=1e-6)
        exact = {e: c for c, e in cosines}
        assert all(abs(exact[e] - s) < 1e-6 for s, e in got)
    assert index.opened < searched * index.blocks
    assert index.nearest(np.zeros(0, np.int64), np.zeros(0)) == []


def test_equal_examples_are_voters_in_order():
    n = 70
    index = toxicity.Index(np.zeros(1, np.uint64), np.ones(1), np.zeros(1), (np.arange(n), np.zeros(n, np.int64), np.ones(n, np.int64)), np.arange(n) % 2, np.arange(n)[::-1], None)
    got = index.nearest(np.zeros(1, np.int64), np.ones(1))
    assert [e for _, e in got] == list(range(toxicity.NEIGHBOURS)) and [int(index.ids[e]) for _, e in got] == list(range(toxicity.NEIGHBOURS))


def slow_scores(rows, labelled):
    """Scores of (doc_id, text) rows from {doc_id: label}, by every term of every example."""

    def terms(text):
        return Counter(t for c in text.split() for t in toxicity.word_terms(c))

    examples = {d: terms(t) for d, t in rows if d in labelled}
    n, marked = len(examples), sum(labelled[d] for d in examples)
    there, hits = Counter(t for e in examples.values() for t in e), Counter(t for d, e in examples.items() if labelled[d] for t in e)
    often = sorted(t for t, k in there.items() if k >= toxicity.MIN_EXAMPLES)
    strength, weight = toxicity.term_weights(np.array([there[t] for t in often], float), np.array([hits[t] for t in often], float), n, marked)
    strength, weight = (dict(zip(often, x.tolist(), strict=True)) for x in (strength, weight))
    weight = {t: w for t, w in weight.items() if strength[t] > 0 or there[t] <= max(toxicity.COMMON, int(toxicity.COMMON_SHARE * n))}

    def unit(counts):
        raw = {t: (1 + math.log(k)) * weight[t] for t, k in counts.items() if t in weight}
        size = math.sqrt(sum(w * w for w in raw.values()))
        return {t: w / size for t, w in raw.items()}

    vectors = {d: unit(e) for d, e in examples.items()}
    silent = [d for d, e in examples.items() if not any(strength.get(t, 0) >= 0.5 for t in e)]
    prior = (sum(labelled[d] for d in silent) + marked / n) / (len(silent) + 1)
    out = {}
    for d, text in rows:
        own = unit(terms(text))
        near = sorted(((sum(w * v.get(t, 0.0) for t, w in own.items()), labelled[e]) for e, v in vectors.items()), reverse=True)[: toxicity.NEIGHBOURS]
        weight_sum = sum(s * s for s, _ in near)
        out[d] = (sum(s * s for s, y in near if y) + toxicity.PRIOR_WEIGHT * prior) / (weight_sum + toxicity.PRIOR_WEIGHT)
    return out


def test_scores_by_brute_force(spark, tiny_dir):
    docs, labels = read_table(spark, tiny_dir, "documents"), read_table(spark, tiny_dir, "labels")
    rows = [(r["doc_id"], r["text"]) for r in docs.collect()]
    learned = {r["doc_id"]: r["toxic"] for r in labels.collect() if zlib.crc32(str(r["doc_id"]).encode()) % 4 != 2}
    want = slow_scores(rows, learned)
    got = {r["doc_id"]: r["score"] for r in toxicity.score_held_out(docs, labels).collect()}
    assert got.keys() == want.keys()
    # copies among the examples may tie for the last place among the voters, with either label
    assert sum(abs(got[d] - want[d]) > 1e-5 for d in want) <= len(want) // 50


def test_toxicity_held_out(spark):
    sf = "/root/testdata/sf0.1"
    docs, labels = read_table(spark, sf, "documents"), read_table(spark, sf, "labels")
    truth = {r["doc_id"]: r["toxic"] for r in labels.collect()}
    got = [r for r in toxicity.score_held_out(docs, labels).collect()]
    assert len(got) == docs.count() and all(0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.3) for r in got)
    held = [(r["predicted"], truth[r["doc_id"]]) for r in got if r["held_out"] and r["doc_id"] in truth]
    hits = sum(p for p, t in held if t)
    assert hits / sum(t for _, t in held) >= 0.9 and hits / sum(p for p, _ in held) >= 0.9


def test_toxicity_edges(spark):
    long = "calm words " * 300_000
    docs = spark.createDataFrame([(k, "bad word here" if k % 2 else "good word here", "x") for k in range(60)] + [(None, None, "x"), (7, "", "x"), (99, "so bad", "x"), (98, long, "x"), (97, long + "bad", "x")], "doc_id bigint, text string, label string")
    labels = spark.createDataFrame([(k, k % 2, 1) for k in range(60)] + [(None, 1, 1), (5, None, 0), (6, 7, 0)], "doc_id bigint, toxic int, quality int")
    index = toxicity.learn(docs, labels)
    assert index.terms.tolist() == sorted(map(toxicity.term_number, ("bad", "good", "goo*", "word", "wor*", "here", "her*"))) and len(index.ids) == 60
    got = {r["doc_id"]: r["predicted"] for r in toxicity.score(docs, index).collect()}
    assert (got[99], got[97], got[98], got[None], got[2]) == (1, 1, 0, 0, 0)
    kept = toxicity.reject(docs, labels)
    assert kept.columns == docs.columns and kept.count() == 33
    assert toxicity.score_held_out(docs, labels.limit(0)).where("predicted = 1").count() == 0
    assert toxicity.score_held_out(docs.limit(0), labels).count() == 0


@pytest.mark.parametrize(("dimensions", "bits"), [(2, 3), (3, 2), (3, 4)])
def test_curve_visits_neighbours(dimensions, bits):
    table = sharding.curve_table(dimensions, bits)
    assert sorted(table) == list(range(1 << dimensions * bits))
    side = 1 << bits
    cells = sorted(range(len(table)), key=table.__getitem__)
    coordinates = [[c // side**k % side for k in range(dimensions)] for c in cells]
    assert all(sum(abs(x - y) for x, y in zip(a, b, strict=True)) == 1 for a, b in zip(coordinates, coordinates[1:], strict=False))


def test_shards(spark):
    docs = read_table(spark, "/root/testdata/sf0.01", "documents")
    assigned = sharding.assign(docs, 24)
    got = assigned.collect()
    counts = [sum(r["shard"] == s for r in got) for s in range(24)]
    assert sum(counts) == docs.count() and max(counts) - min(counts) <= 1
    for s in range(24):
        assert sorted(r["slot"] for r in got if r["shard"] == s) == list(range(counts[s]))
    bounds = sharding.shard_bounds(docs, ["n_chars", "lang"]).collect()
    assert len(bounds) == 24 and sum(b["n_rows"] for b in bounds) == docs.count()
    whole = docs.selectExpr("max(n_chars) - min(n_chars)").first()[0]
    spans = sorted(b["max_n_chars"] - b["min_n_chars"] for b in bounds)
    assert spans[12] < whole / 4  # half of the files hold a quarter of the range or less
    present = docs.join(assigned, "doc_id").where("lang = 'es'").select("shard").distinct().count()
    assert present < 16  # a third of the files need no look for one language


def test_shards_edges(spark, tmp_path):
    docs = spark.createDataFrame([(1, None, "x"), (None, "é", None), (1, None, "x")], "doc_id bigint, text string, shard string")
    got = sharding.assign(docs).collect()
    assert sorted((r["size"], r["slot"]) for r in got) == [(8, 0), (8, 0), (10, 0)] and len({r["shard"] for r in got}) == 3
    assert sharding.assign(docs.limit(0)).count() == 0
    sharding.write_shards(docs, str(tmp_path / "out"), 2)
    back = spark.read.parquet(str(tmp_path / "out"))
    assert sorted(str(tuple(r)) for r in back.select("doc_id", "text", "shard_").collect()) == sorted(str(tuple(r)) for r in docs.collect())
    assert back.groupBy("shard").count().count() == 2
    same = spark.createDataFrame([(4, "a"), (4, "b"), (4, "b"), (5, None)], "doc_id bigint, text string")
    assert sharding.shard_bounds(same, ["text"], 1).first()["n_rows"] == 4


def test_shards_by_brute_force(spark):
    docs = read_table(spark, "/root/testdata/sf0.01", "documents")
    levels = docs.select("doc_id", "text", sharding.level_of_name("lang").alias("a"), sharding.level_of_name("source").alias("b")).collect()
    table, side, rows = sharding.curve_table(3, sharding.BITS), 1 << sharding.BITS, []
    for x in levels:
        raw = (x["text"] or "").encode()
        size = len(raw) + 8
        level = min(side - 1, max(0, size.bit_length() - 4))
        rows.append((table[(level * side + x["a"]) * side + x["b"]], size, zlib.crc32(raw), x["doc_id"]))
    small, more = divmod(len(rows), 24)
    want, at = {}, 0
    for shard in range(24):
        for slot in range(small + (shard < more)):
            want[sorted(rows)[at][3]] = (shard, slot)
            at += 1
    assert {r["doc_id"]: (r["shard"], r["slot"]) for r in sharding.assign(docs, 24).collect()} == want


def test_benchmark_items_by_brute_force(spark, tiny_dir):
    docs, items = read_table(spark, tiny_dir, "documents"), read_table(spark, tiny_dir, "benchmark")
    want = set()
    shingles = {r["item_id"]: set(decontam.grams(decontam.words(r["text"]))) for r in items.collect()}
    for r in docs.collect():
        there = set(decontam.grams(decontam.words(r["text"])))
        want |= {(r["doc_id"], k) for k, s in shingles.items() if len(s & there) / len(s) >= 0.8}
    assert {(r["doc_id"], r["item_id"]) for r in decontam.matches(docs, items).collect()} == want and want
    assert docs.count() - decontam.decontaminate(docs, items).count() == len({d for d, _ in want})


def test_benchmark_items_in_passes(spark, tiny_dir, monkeypatch):
    docs, items = read_table(spark, tiny_dir, "documents"), read_table(spark, tiny_dir, "benchmark")
    want = {(r["doc_id"], r["item_id"]) for r in decontam.matches(docs, items).collect()}
    monkeypatch.setattr(decontam, "ITEMS", 15)
    assert {(r["doc_id"], r["item_id"]) for r in decontam.matches(docs, items).collect()} == want


def test_benchmark_items_far_into_long_texts():
    rng = random.Random(4)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(5))
    items = [" ".join(word() for _ in range(n)) for n in (3, 12, 60)]
    noise = [word() for _ in range(20_000)]
    texts = ["", "…", " ".join(noise), *[" ".join(noise[:at]) + " " + item.upper().replace(" ", ", ") + "! " + " ".join(noise[at:]) for item in items for at in (0, 777, 20_000)]]
    found = decontam.Matcher(decontam.Index(decontam.Items([5, 6, 7], items))).match(texts)
    assert [sorted(f) for f in found] == [[], [], [], *[[k] for k in range(3) for _ in range(3)]]


def test_many_benchmark_items_open_few_blocks():
    rng = random.Random(11)
    vocabulary = ["".join(rng.choice("abcdefghij") for _ in range(4)) for _ in range(6000)]
    words = lambda n: [vocabulary[int(6000 * rng.random() ** 2)] for _ in range(n)]
    items = [" ".join(words(rng.randint(6, 40))) for _ in range(30_000)]
    texts = [" ".join([*words(rng.randint(0, 300)), *items[k].split(), *words(rng.randint(0, 300))]) for k in range(0, 30_000, 1000)] + [" ".join(words(500)) for _ in range(10)]
    matcher = decontam.Matcher(decontam.Index(decontam.Items(list(range(30_000)), items)))
    got = [set(f) for f in matcher.match(texts)]
    shingles = [set(decontam.grams(decontam.words(t))) for t in items]
    want = []
    for t in texts:
        there = set(decontam.grams(decontam.words(t)))
        want.append({k for k, own in enumerate(shingles) if len(own & there) >= 0.8 * len(own)})
    assert got == want and all(k in found for k, found in zip(range(0, 30_000, 1000), got, strict=False))
    assert matcher.opened < matcher.possible / 20


def test_benchmark_edges(spark):
    docs = spark.createDataFrame([(1, None, "x"), (None, "one two three four five six", "y"), (2, "", None)], "doc_id bigint, text string, item_id string")
    items = spark.createDataFrame([(1, None), (2, ""), (3, "One two three four five six."), (3, "!!")], "item_id bigint, text string")
    got = decontam.matches(docs, items).collect()
    assert [(r["doc_id"], r["item_id"]) for r in got] == [(None, 3)]
    kept = decontam.decontaminate(docs, items)
    assert kept.columns == docs.columns and kept.count() == 2
    assert decontam.matches(docs.limit(0), items).count() == 0 and decontam.matches(docs, items.limit(0)).count() == 0


def test_hot_doc_id_is_one_example(spark):
    docs = spark.createDataFrame([(1, f"bad {k}") for k in range(300)] + [(k, "bad" if k % 2 else "good") for k in range(2, 80)], "doc_id bigint, text string")
    labels = spark.createDataFrame([(k, k % 2, 1) for k in range(1, 80)], "doc_id bigint, toxic int, quality int")
    assert len(toxicity.learn(docs, labels).labels) == 79


def test_all_examples_are_indexed(spark):
    docs = spark.createDataFrame([(k, f"bad word w{k % 9}" if k % 2 else "calm quiet prose") for k in range(60)], "doc_id bigint, text string")
    labels = spark.createDataFrame([(k, k % 2) for k in range(60)], "doc_id bigint, toxic int")
    index = toxicity.learn(docs, labels)
    assert len(index.labels) == 60 and set(map(toxicity.term_number, ("calm", "quiet", "prose", "quie*", "word"))) <= set(index.terms.tolist())
    ((_, evidence),) = toxicity.Scorer(index).score(["a quiet day"])
    assert [e.split(":")[1] for e in evidence.split(",")] == ["0", "0", "0"]
    again = pickle.loads(pickle.dumps(index))
    assert again.terms.tolist() == index.terms.tolist()
    assert toxicity.Scorer(again).score(["a quiet day", "bad"]) == toxicity.Scorer(index).score(["a quiet day", "bad"])

import gzip
import hashlib
import itertools
import math
import random
import re
import zlib
from collections import Counter

import numpy as np
import pytest
import xxhash

from condensa.llm import decontamination, lm_scoring, toxicity, warc
from condensa.llm.common import new_path
from condensa.llm.quality_rules import fit_rules, learn_and_apply, text_statistics


def test_statistics_equal_plain_python(spark):
    r = random.Random(1)
    line = lambda: " ".join(r.choice(["a", "bé", "###", "x|y", "Go!", "12"]) for _ in range(r.randint(0, 9)))
    texts = ["", " ", "\n", "a\x1cb c d", None, "w " * 40, *("\n".join(line() for _ in range(r.randint(1, 12))) for _ in range(80))]
    got = {x["doc_id"]: x for x in text_statistics(spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")).collect()}
    word = re.compile("[^\x20\x09-\x0d]+")
    for d, t in enumerate(texts):
        t = t or ""
        w = word.findall(t)
        windows = [tuple(w[k : k + 5]) for k in range(len(w) - 4)]
        repeat = {p for k, x in enumerate(windows) if windows.count(x) > 1 for p in range(k, k + 5)}
        lines = [x for x in t.split("\n") if word.search(x)]
        x = got[d]
        assert (x["n_words"], x["word_chars"], x["n_symbols"], x["n_dup_lines"], x["n_repeat_words"]) == (len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in t), len(lines) - len(set(lines)), len(repeat)), t


def test_rules_find_a_planted_threshold(spark):
    r = random.Random(2)
    docs = [(k, " ".join("word" + ("###" if k % 5 == 0 else "") for _ in range(r.randint(20, 60)))) for k in range(400)]
    judged, rules = learn_and_apply(spark.createDataFrame(docs, "doc_id bigint, text string"), spark.createDataFrame([(k, int(k % 5 > 0)) for k, _ in docs], "doc_id bigint, quality int"))
    got = {x["doc_id"]: x["rule"] for x in judged.collect()}
    assert rules.rules and all((got[k] is not None) == (k % 5 == 0) for k, _ in docs)


def test_no_labels_no_rules(spark):
    judged, rules = learn_and_apply(spark.createDataFrame([(1, "a b c"), (2, None)], "doc_id bigint, text string"), spark.createDataFrame([], "doc_id bigint, quality int"))
    assert not rules.rules and {x["doc_id"]: x["kept"] for x in judged.collect()} == {1: False, 2: False}


def test_masks_hit_every_window_with_two_substitutions():
    for bad in itertools.combinations(range(decontamination.WINDOW), 2):
        assert any(all(s + k not in bad for k, c in enumerate(m) if c == "1") for m in decontamination.MASKS for s in range(decontamination.WINDOW - len(m) + 1)), bad


def test_overlaps_equal_brute_force(spark, monkeypatch):
    monkeypatch.setattr(decontamination, "BLOCK_TOKENS", 60)  # several blocks
    r = random.Random(3)
    words = ["".join(r.choice("abcdefg") for _ in range(r.randint(2, 6))) for _ in range(300)]
    items = [(k, " ".join(r.choice(words) for _ in range(r.randint(6, 30)))) for k in range(20)] + [(20, None), (21, ""), (22, "a b")]
    docs = []
    for k in range(60):
        own = [r.choice(words) for _ in range(r.randint(0, 60))]
        if k % 2:
            part = items[r.randrange(20)][1].split()[: r.randint(5, 30)]
            for _ in range(r.randint(0, 3)):
                part[r.randrange(len(part))] = "changed"
            own[len(own) // 2 : len(own) // 2] = part
        docs.append((k, " ".join(own)))
    docs += [(90, None), (91, "")]

    def match(a, b):
        size = min(decontamination.WINDOW, len(b))
        return size > 0 and any(sum(x == y for x, y in zip(a[i : i + size], b[j : j + size])) >= decontamination.AGREE * size for i in range(len(a) - size + 1) for j in range(len(b) - size + 1))

    items += [(30 + n, " ".join(r.choice(words) for _ in range(n))) for n in range(1, 15)]
    docs += [(100 + n, f"{docs[0][1]} {items[-15 + n][1]} {docs[2][1]}") for n in range(1, 15)]
    want = {(d, i) for d, t in docs for i, u in items if match(decontamination.tokens(t), decontamination.tokens(u))}
    frames = spark.createDataFrame(docs, "doc_id bigint, text string"), spark.createDataFrame(items, "item_id bigint, text string")
    got = {(x["doc_id"], x["item_id"]) for x in decontamination.overlaps(*frames).collect()}
    assert got == want and len(want) > 30
    kept = {x["doc_id"] for x in decontamination.without_overlaps(*frames).collect()}
    assert kept == {d for d, _ in docs} - {d for d, _ in want}


@pytest.mark.parametrize("n", range(1, 14))
def test_every_allowed_placement_of_substitutions_is_found(n):
    item = [f"t{k}" for k in range(n)]
    held = decontamination.TestSet([(1, " ".join(item))])
    of = lambda words: np.array([xxhash.xxh64_intdigest(w) for w in words], np.uint64)
    allowed = n - math.ceil(decontamination.AGREE * n)
    for places in itertools.combinations(range(n), allowed):
        text = ["before", *("changed" if k in places else w for k, w in enumerate(item)), "behind"]
        assert held.overlaps(of(text)), (n, places)
    if n > allowed + 1:
        assert not held.overlaps(of(["before", *("changed" if k <= allowed else w for k, w in enumerate(item)), "behind"]))


def test_decontamination_of_odd_tables(spark):
    item = " ".join(f"w{k}" for k in range(20))
    docs = spark.createDataFrame([(None, item, 1), (None, item, 1), (5, "clean text", 2), (5, None, 2), (6, f"x {item} y", 3)], "doc_id bigint, text string, item_id int")
    tests = spark.createDataFrame([(1, item), (1, item), (None, item), (2, None)], "item_id bigint, text string")
    assert [x["text"] for x in decontamination.without_overlaps(docs, tests).orderBy("text").collect()] == [None, "clean text"]
    found = [(x["doc_id"], x["item_id"]) for x in decontamination.overlaps(docs.drop("item_id"), tests).collect()]
    assert sorted(map(str, found)) == sorted(map(str, [(d, i) for d in (None, None, 6) for i in (1, 1, None)]))
    empty = tests.limit(0)
    assert decontamination.without_overlaps(docs, empty).count() == 5 and decontamination.overlaps(docs, empty).count() == 0
    assert decontamination.without_overlaps(docs.limit(0), tests).count() == 0


def test_warc_of_odd_tables_and_a_spoiled_payload(spark):
    kind = "page_id bigint, url string, html string"
    page = "<p>text</p>" * 30
    for rows in ([], [(None, "u", page), (2, "u", page), (2, "u", page), (2, "v", None)]):
        root = new_path(spark, "warc")
        index = warc.write_archives(warc.with_revisits(spark.createDataFrame(rows, kind)), root)
        got = warc.read_archives(index, root).collect()
        assert len(got) == len(rows)
    with pytest.raises(ValueError, match="digest"):
        warc.parse(warc.record(1, "http://x", b"abd", hashlib.sha256(b"abc").hexdigest()))


def test_label_model_equals_plain_expectation_maximisation():
    """Independent voters, labelled and unlabelled rows: the same rates by a loop over rows."""
    r = np.random.default_rng(5)
    truth = r.random(400) < 0.3
    fires = np.array([r.random(400) < np.where(truth, a, b) for a, b in ((0.8, 0.05), (0.6, 0.1), (0.5, 0.02), (0.3, 0.3))]).T.astype(float)
    marks = np.where(np.arange(400) < 150, truth, -1).astype(int)
    post = toxicity.label_model(fires, marks, 0.3)
    assert ((post > 0.5) == truth).mean() > 0.9
    # One more step by hand, from the posterior it ended on.
    hand = []
    p1 = [(sum(post[i] * fires[i, v] for i in range(400)) + 0.5) / (post.sum() + 1) for v in range(4)]
    p0 = [(sum((1 - post[i]) * fires[i, v] for i in range(400)) + 0.5) / ((1 - post).sum() + 1) for v in range(4)]
    hit = min(0.99, max(0.6, sum(post[i] for i in range(150) if marks[i] == 1) / sum(post[:150])))
    miss = min(0.995, max(0.6, sum(1 - post[i] for i in range(150) if marks[i] == 0) / sum(1 - post[:150])))
    for i in range(400):
        z = math.log(0.3 / 0.7) + sum(math.log(p1[v] / p0[v]) if fires[i, v] else math.log((1 - p1[v]) / (1 - p0[v])) for v in range(4))
        z += {1: math.log(hit / (1 - miss)), 0: math.log((1 - hit) / miss), -1: 0.0}[int(marks[i])]
        hand.append(1 / (1 + math.exp(-z)))
    assert np.abs(np.array(hand) - post).max() < 2e-2


def test_correlated_voters_share_their_weight():
    r = np.random.default_rng(6)
    one = (r.random(300) < 0.3).astype(float)
    fires = np.stack([one, one, one, (r.random(300) < 0.3).astype(float)], axis=1)
    rates = fires.mean(0)
    found = toxicity.together(fires, np.full(300, 0.5), rates, rates)
    assert found[:3, :3].min() > 0.99 and found[3, :3].max() == 0


def test_warc_round_trip(spark):
    page = "<p>é</p>" * 30
    rows = [(3, "http://a/\n x", page), (1, None, page), (2, "http://b", None), (4, "http://c", "short"), (5, "http://d", "short"), (6, "http://e", page + "\r\n\r\n"), (7, "u", page)]
    root = new_path(spark, "warc")
    index = warc.write_archives(warc.with_revisits(spark.createDataFrame(rows, "page_id bigint, url string, html string")), root)
    got = {x["page_id"]: x for x in warc.read_archives(index, root).collect()}
    assert {k: (v["record_type"], v["refers_to"]) for k, v in got.items()} == {1: ("response", None), 3: ("revisit", 1), 7: ("revisit", 1), 2: ("response", None), 4: ("response", None), 5: ("response", None), 6: ("response", None)}
    for k, _, html in rows:
        raw = (html or "").encode()
        assert got[k]["declared_bytes"] == len(raw) and got[k]["declared_digest"] == hashlib.sha256(raw).hexdigest()
        assert got[k]["payload"] in (None, raw)
    some = warc.read_archives(index.where("page_id in (1, 6)"), root, gap=0, span=1).collect()
    assert {x["page_id"] for x in some} == {1, 6}


def test_warc_records_are_gzip_members():
    raw = warc.record(1, "http://x", b"abc", hashlib.sha256(b"abc").hexdigest())
    packer = zlib.compressobj(6, zlib.DEFLATED, 31)
    assert warc.parse(gzip.decompress(packer.compress(raw) + packer.flush()))[6] == b"abc"


def test_toxicity_learns_unknown_words_and_never_reads_held_out_labels(spark):
    r = random.Random(6)
    words = ["".join(r.choice("abcdefghij") for _ in range(6)) for _ in range(500)]
    docs, labels = [], []
    for k in range(500):
        bad = k % 7 == 0
        own = [r.choice(words) for _ in range(60)]
        if bad:
            own[10], own[30] = "zorgword", "zorgish"
        docs.append((k, " ".join(own)))
        labels.append((k, int(bad)))
    frame, marks = spark.createDataFrame([*docs, (900, None), (901, "")], "doc_id bigint, text string"), spark.createDataFrame(labels, "doc_id bigint, toxic int")
    model = toxicity.fit(frame, marks)
    got = {x["doc_id"]: x["score"] for x in toxicity.score(frame, spark.sparkContext.broadcast(model)).collect()}
    assert all((got[d] >= 0.5) == bool(t) for d, t in labels) and got[900] < 0.5 and got[901] < 0.5
    flipped = spark.createDataFrame([(d, 1 - t if zlib.crc32(str(d).encode()) % 5 == 0 else t) for d, t in labels], "doc_id bigint, toxic int")
    again = toxicity.fit(frame, flipped)
    assert again.names == model.names and abs(again.weights - model.weights).max() < 1e-9
    kept = toxicity.without_toxic(frame, spark.sparkContext.broadcast(model))
    assert kept.columns == frame.columns and kept.count() == len(docs) + 2 - sum(t for _, t in labels)
    assert toxicity.fit(frame, marks.limit(0)).score("you are an idiot and a moron") >= 0.5


def test_toxicity_tries_rare_words_behind_many_common_ones(spark):
    r = random.Random(16)
    words = ["".join(r.choice("abcdefghij") for _ in range(6)) for _ in range(1500)]
    docs = [(k, " ".join([r.choice(words) for _ in range(400)] + ["qzarg"] * (k < 10))) for k in range(200)]
    model = toxicity.fit(spark.createDataFrame(docs, "doc_id bigint, text string"), spark.createDataFrame([(k, int(k < 60)) for k in range(200)], "doc_id bigint, toxic int"))
    assert any(n.startswith("qzarg") for n in model.names)


def test_lm_prefers_the_target(spark):
    r = random.Random(7)
    good, bad = [f"good{k}" for k in range(30)], [f"bad{k}" for k in range(30)]
    docs = [(k, " ".join(r.choice(good if k % 2 else bad) for _ in range(80))) for k in range(100)] + [(200, None), (201, "")]
    ids = spark.createDataFrame([(k,) for k in range(1, 60, 2)], "doc_id bigint")
    got = {x["doc_id"]: x for x in lm_scoring.score_documents(spark.createDataFrame(docs, "doc_id bigint, text string"), ids).collect()}
    assert max(got[k]["score"] for k in range(1, 100, 2)) < min(got[k]["score"] for k in range(0, 100, 2))
    assert got[200]["n_tokens"] == 0 and got[201]["score"] == 0.0 and got[1]["n_tokens"] == 80


def test_lm_counts_words_and_pairs_themselves(spark):
    """Equal to plain counts, for words that share their hash's 17 lowest bits too."""
    by_slot = {}
    for k in range(3000):
        by_slot.setdefault(xxhash.xxh64_intdigest(f"w{k}") % (1 << 17), []).append(f"w{k}")
    words = [w for ws in by_slot.values() if len(ws) > 1 for w in ws]
    assert len(words) > 20
    r = random.Random(12)
    docs = [(k, " ".join(r.choice(words) for _ in range(r.randint(1, 40)))) for k in range(60)] + [(70, None), (71, "..."), (None, "w1 w2"), (3, "w1")]
    target = {*range(0, 30, 2), 3, 71}
    models = []
    for texts in ([t for _, t in docs], [t for d, t in docs if d in target]):
        runs = [lm_scoring.TOKEN.findall((t or "").lower()) for t in texts]
        models.append((Counter(w for x in runs for w in x), Counter(w for x in runs if x for w in [None, *x[:-1]]), Counter(p for x in runs if x for p in zip([None, *x], x))))
    vocabulary = len(models[0][0])

    def loss(x, model, seen):
        pairs = list(zip([None, *x], x))
        own = [Counter(x), Counter(b for b, _ in pairs), Counter(pairs)] if seen else [Counter()] * 3
        bits = 0.0
        for b, w in pairs:
            word, base, joint = (m[y] - o[y] for m, o, y in zip(model, own, (w, b, (b, w))))
            word = (word + lm_scoring.ADD) / (model[0].total() - seen * len(x) + lm_scoring.ADD * vocabulary)
            bits -= math.log2((1 - lm_scoring.BACKOFF) * joint / base + lm_scoring.BACKOFF * word if base else word)
        return bits / len(x) if x else 0.0

    want = []
    for d, t in docs:
        x = lm_scoring.TOKEN.findall((t or "").lower())
        want.append((d if d is not None else -1, len(x), loss(x, models[1], d in target), loss(x, models[0], True)))
    ids = spark.createDataFrame([(d,) for d in target], "doc_id bigint")
    frame = spark.createDataFrame(docs, "doc_id bigint, text string").repartition(3)
    got = [(x["doc_id"] if x["doc_id"] is not None else -1, x["n_tokens"], x["target_loss"], x["background_loss"]) for x in lm_scoring.score_documents(frame, ids).collect()]
    assert np.allclose(sorted(got), sorted(want))


def test_fit_rules_takes_both_kinds_of_thresholds(spark):
    rows = [(k, int(k % 10 < 3), float(k % 10), 1.0) for k in range(600)]
    rules = fit_rules(spark.createDataFrame(rows, "doc_id bigint, bad int, x double, y double"), ("x", "y"))
    assert rules.rules and str(rules.rules[0]).startswith("x <= 2")


def test_pipeline_stages_keep_unlike_texts_of_equal_ids(spark, tmp_path):
    import corpus_pipeline

    r = random.Random(19)
    prose = lambda: " ".join("".join(r.choice("abcdefghij") for _ in range(6)) for _ in range(60))
    a, b, c, d, e, item = (prose() for _ in range(6))
    rows = [(None, a), (None, b), (1, c), (1, d), (None, c), (2, d), (2, e), (2, e), (3, a)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = [(x["doc_id"], x["text"]) for x in corpus_pipeline.near_duplicates_stage(spark, docs, "").collect()]
    assert len(got) == 5 and set(got) == {(None, b), (1, c), (1, d), (2, e), (3, a)}
    spark.createDataFrame([(1, item)], "item_id bigint, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    docs = spark.createDataFrame([(None, a + " " + item), (None, b), (1, c), (1, item)], "doc_id bigint, text string")
    got = [(x["doc_id"], x["text"]) for x in corpus_pipeline.decontamination_stage(spark, docs, str(tmp_path)).collect()]
    assert len(got) == 2 and set(got) == {(None, b), (1, c)}


def test_pipeline_stages_on_a_small_corpus(spark, tmp_path):
    import corpus_pipeline

    r = random.Random(9)
    words = ["".join(r.choice("abcdefghij") for _ in range(6)) for _ in range(3000)]
    prose = lambda n: " ".join(r.choice(words) for _ in range(n))
    item, passage = prose(25), prose(90)
    texts = {k: prose(120) for k in range(60)}
    labels = [(k, 1, 0) for k in range(60)]
    for k in range(60, 80):
        texts[k] = prose(50) + " zorgword zorgish " + prose(50)
        labels.append((k, 1, 1))
    texts[100], texts[101] = texts[1], texts[2] + " more"
    texts[102], texts[103] = prose(60) + " " + passage, prose(60) + " " + passage + " " + prose(10)
    texts[104] = prose(60) + " " + item
    texts[105] = None
    docs = spark.createDataFrame([(k, t, "en", "s", len(t or "")) for k, t in texts.items()], "doc_id bigint, text string, lang string, source string, n_chars bigint")
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame(labels, "doc_id bigint, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    spark.createDataFrame([(1, item)], "item_id bigint, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    got = {x["doc_id"]: x for x in corpus_pipeline.run(spark, str(tmp_path)).collect()}
    assert set(got) == {*range(60), 102, 103, 105}
    assert got[103]["decoded"].split() == texts[103].split()[:60] + texts[103].split()[150:] and got[102]["decoded"] == texts[102]
    assert [n for n, _ in corpus_pipeline.STAGES] == ["toxicity", "near_duplicates", "repeated_passages", "decontamination", "byte_bpe"]


@pytest.mark.parametrize("name", ["op2_byte_bpe", "op5_token_counts"])
def test_queries_are_registered(name):
    from condensa.llm import registry

    assert name in registry.queries() and {f"op{n}" for n in range(1, 11)} <= {q.split("_")[0] for q in registry.queries()}

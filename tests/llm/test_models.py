"""License scan, language, pseudo-likelihood, toxicity, mixing and the pipeline."""

import random
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F
from tests.llm.conftest import ROWS

from grovewalk.llm import language_id, license_scan, pseudo_likelihood, source_mix, toxicity_pu


def test_license_scan_finds_changed_texts():
    index = license_scan.TemplateIndex(license_scan.TEMPLATES)
    for name, text in license_scan.TEMPLATES.items():
        found = {r[0]: r for r in index.scan(f"Some words before.\n{text}\nand some after it")}
        assert found[name][1] == 1.0
        a, b = found[name][4:]
        assert license_scan.words(f"Some words before.\n{text}\nand some after it"[a:b]) == license_scan.words(text)
    words = license_scan.TEMPLATES["MIT"].split()
    rng = random.Random(1)
    changed = [w if rng.random() > 0.08 else "changed" for w in words]
    got = index.scan(" ".join(["x"] * 50 + changed + ["y"] * 50))
    assert got[0][0] == "MIT" and got[0][1] > 0.8
    gone = words[:30] + words[36:]
    assert index.scan(" ".join(gone))[0][0] == "MIT"
    assert index.scan("the license of the software is granted to any person") == []
    assert index.scan(None) == index.scan("") == index.scan("one two") == []
    twice = index.scan("Released under the MIT License. " + "word " * 30 + "Released under the MIT License.")
    assert [r[0] for r in twice] == ["MIT notice", "MIT notice"]


def test_license_scan_aligns_short_templates():
    """Every text that has 0.8 of a short notice is found, whatever word is changed, dropped or put in."""
    index = license_scan.TemplateIndex(license_scan.TEMPLATES)
    for name in ("MIT notice", "Apache-2.0 notice", "CC-BY-NC-4.0 notice"):
        words = license_scan.words(license_scan.TEMPLATES[name])
        for i in range(len(words)):
            for edit in ([*words[:i], "zzz", *words[i + 1 :]], [*words[:i], *words[i + 1 :]], [*words[:i], "zzz", *words[i:]]):
                kept = len(words) - (len(edit) <= len(words))
                found = [r for r in index.scan(" ".join(["before", *edit, "after"])) if r[0] == name]
                assert [r[2] for r in found] == [kept] if kept >= 0.8 * len(words) else not found
    own = license_scan.TemplateIndex({"tiny": "All rights reserved"})
    assert [r[:2] for r in own.scan("x All rights reserved. y")] == [("tiny", 1.0)]


def brute_align(t, d):
    """Longest common subsequence without a band."""
    best = np.zeros((len(t) + 1, len(d) + 1), int)
    for i, a in enumerate(t):
        for j, b in enumerate(d):
            best[i + 1, j + 1] = max(best[i, j + 1], best[i + 1, j], best[i, j] + (a == b))
    return best[-1, -1]


def test_alignment_is_the_longest_common_subsequence():
    rng = random.Random(2)
    t = license_scan.words(license_scan.TEMPLATES["ISC"])
    index = license_scan.TemplateIndex({"t": " ".join(t)})
    for _ in range(20):
        d = [w for w in t if rng.random() > 0.1]
        for _ in range(3):
            d.insert(rng.randrange(len(d)), "zzz")
        ids = np.array([index.number.get(w, 0) for w in d])
        matched, first, last = index.align(0, ids, 0)
        assert matched == brute_align(t, d) and 0 <= first <= last < len(d)


def brute_scan(index, k, ids, least):
    """Whether any stretch of the text about as long as the template has the share of its words in order: no index, no band."""
    t, n = index.ids[k], len(index.ids[k])
    spans = (ids[a : a + n + index.band(k)] for a in range(max(1, len(ids) - n + index.band(k) + 1)))
    return any(np.isin(x, t).sum() >= least * n and brute_align(t.tolist(), x.tolist()) >= least * n for x in spans)


def test_scan_finds_what_brute_force_finds():
    """Repeated clauses, several copies, changed words: every template that a text has is found as often as it is there."""
    index = license_scan.TemplateIndex({k: license_scan.TEMPLATES[k] for k in ("ISC", "GPL-3.0", "MPL-2.0", "Unlicense", "CC-BY-4.0")})
    rng = random.Random(8)
    for trial in range(30):
        parts, there = [], {k: 0 for k in index.names}
        for _ in range(rng.randrange(1, 5)):
            name = rng.choice(index.names)
            words = license_scan.TEMPLATES[name].split()
            if rng.random() < 0.5:  # clauses of it, again and again
                a = rng.randrange(max(1, len(words) - 6))
                parts += [" ".join(words[a : a + rng.randrange(4, 9)])] * rng.randrange(1, 40)
            else:
                there[name] += 1
                parts.append(" ".join(w if rng.random() > 0.06 else "zzz" for w in words))
            parts.append(" ".join(["filler"] * 120))
        text = "\n".join(parts)
        ids = np.array([index.number.get(w, 0) for w in license_scan.words(text)])
        found = [r[0] for r in index.scan(text)]
        for k, name in enumerate(index.names):
            want = brute_scan(index, k, ids, license_scan.COVERAGE)
            assert (name in found) == want, (trial, name)
            assert found.count(name) <= there[name] or not there[name]


def test_a_whole_license_behind_repeated_clauses():
    index = license_scan.TemplateIndex(license_scan.TEMPLATES)
    mit = license_scan.TEMPLATES["MIT"]
    for n in (1, 20, 60, 300):
        clauses = " ".join(mit.split()[20:40] + ["\n"]) * n
        for text in (clauses + mit, mit + " " + clauses, clauses + mit + " " + clauses + mit):
            whole = [r for r in index.scan(text) if r[0] == "MIT" and r[1] == 1.0]
            assert len(whole) == text.count(mit) and all(text[r[4] : r[5]] == mit.rstrip(".") for r in whole)


def test_op1_on_odd_rows(spark, odd, none, docs):
    assert license_scan.scan(odd).count() == 0 and license_scan.scan(none).count() == 0
    got = {(r["doc_id"], r["license"]) for r in license_scan.scan(docs).collect()}
    plain = {name: text for name, text in license_scan.TEMPLATES.items() if name.endswith("notice")}
    want = {(r["doc_id"], n) for r in docs.collect() for n, t in plain.items() if t in r["text"]}
    assert want and {g for g in got if g[1] in plain} == want
    two = spark.createDataFrame([(1, "Licensed under CC BY-NC 4.0."), (1, "Licensed under CC BY-NC 4.0."), (None, "Licensed under CC BY-NC 4.0.")], "doc_id long, text string")
    assert license_scan.scan(two).count() == 3


def crc(i):
    return zlib.crc32(("" if i is None else str(i)).encode())


def test_op4_learns_and_holds_out(spark, odd, none):
    big = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    model = language_id.train(big, language_id.fold(4) != 2)
    assert sorted(model.families.classes) == ["germanic", "romance"] and set(model.within) == {"germanic", "romance"}
    rows = language_id.identify(big, model).join(big.select("doc_id", "lang"), "doc_id").collect()
    held = [r for r in rows if crc(r["doc_id"]) % 4 == 2]
    assert np.mean([r["lang_pred"] == r["lang"] for r in held]) > 0.98 and all(0 <= r["score"] <= 1 for r in rows)
    got = {r["doc_id"]: r["lang_pred"] for r in language_id.identify(odd, model).collect()}
    assert got[2] == got[3] == got[8] == "und" and language_id.identify(odd, model).count() == len(ROWS)
    assert got[5] == got[6] == got[7]
    assert language_id.identify(none, model).count() == 0
    untrained = language_id.train(none)
    assert {r["lang_pred"] for r in language_id.identify(odd, untrained).collect()} == {"und"}
    kept = language_id.in_languages(odd, model)
    assert kept.columns == odd.columns and kept.count() == sum(r[1] is not None and any(map(str.isalpha, r[1])) for r in ROWS)


def test_language_stage_rejects_what_fits_no_language(spark, small, none):
    import corpus_pipeline

    docs = spark.read.parquet(f"{small}/documents.parquet")
    junk = ["Litwo! Ojczyzno moja! ty jesteś jak zdrowie; ile cię trzeba cenić", "Все люди рождаются свободными и равными в своем достоинстве и правах.", "xq zvkj wqpz jjkx vbnm qwrt zx plkj hgfd xqzv", "1 2 3"]
    more = docs.unionByName(spark.createDataFrame([(-1 - k, t, None, "x", len(t)) for k, t in enumerate(junk)], docs.schema))
    kept = corpus_pipeline.identify_language(spark, more, small)
    assert kept.columns == docs.columns and sorted(r["doc_id"] for r in kept.collect()) == sorted(r["doc_id"] for r in docs.collect())
    whole = spark.read.parquet("/root/testdata/sf0.1/documents.parquet")
    assert language_id.in_languages(whole, language_id.train(whole), reject=True).count() == whole.count()
    unlabelled = more.withColumn("lang", F.lit(None).cast("string"))
    assert corpus_pipeline.identify_language(spark, unlabelled, small).count() == more.count()


def test_svm_separates():
    rng = np.random.default_rng(3)
    x = rng.standard_normal((400, 20)).astype(np.float32)
    y = np.where(x[:, 0] + 0.5 * x[:, 1] > 0, 1, -1).astype(np.float32)
    w, b = language_id.train_svm(x, y)
    assert ((x @ w + b) * y > 0).mean() > 0.97


def test_trigram_counts_do_not_depend_on_slices(monkeypatch):
    whole = language_id.trigram_counts(ROWS[3][1])
    monkeypatch.setattr(language_id, "_SLICE", 1000)
    assert (language_id.trigram_counts(ROWS[3][1]) == whole).all()


def brute_score(text, net, counts, classes):
    """Log-likelihood word by word from the unfolded network and plain sums: counts by word, classes by word and class."""
    pl, words = pseudo_likelihood, pseudo_likelihood.tokens(text)
    kept = {w for w, n in counts.items() if n >= pl.LEAST_COUNT}
    rest, left, once = (np.ones((pl.ENDINGS, pl.CLASSES)), np.zeros(pl.ENDINGS), np.zeros(pl.ENDINGS))
    for w, n in counts.items():
        if w not in kept:
            rest[pl.ending(w)] += classes[w]
            left[pl.ending(w)] += n
            once[pl.ending(w)] += n
    total = rest.sum(axis=0) + sum(classes[w] for w in kept)
    out = 0.0
    for i, w in enumerate(words):
        around = [net.input(words[i + p]) if 0 <= i + p < len(words) else 0 for p in pl.PLACES]
        h = sum((net.left if p < 0 else net.right)[x].astype(float) for p, x in zip(pl.PLACES, around)) / len(pl.PLACES)
        z = np.exp(h @ net.out + net.bias)
        e = pl.ending(w)
        share = classes[w] if w in kept else rest[e] * (once[e] + 1) / (left[e] + 1) / 2.0**pl.SPELLING_BITS
        out += np.log(z / z.sum() @ (share / total))
    return out


def test_op5_scores_against_brute_force(spark, docs, monkeypatch):
    pl = pseudo_likelihood
    model = pl.train(docs)
    net = pl.fit_network(pl.sample(docs))
    texts = [r["text"] for r in docs.collect()]
    counts, classes = {}, {}
    gate = net.folded()
    for t in texts:
        words = pl.tokens(t)
        flat, at = pl.laid_out([np.array([net.input(w) for w in words], np.int64)])
        for w, q in zip(words, np.rint(gate.weights(flat, at) * pl.UNIT) if words else []):
            counts[w] = counts.get(w, 0) + 1
            classes[w] = classes.get(w, 0) + q.astype(float)
    got = {r["doc_id"]: r for r in pl.score(docs, model).collect()}
    for r in docs.limit(25).collect():
        assert got[r["doc_id"]]["n_tokens"] == len(pl.tokens(r["text"]))
        assert got[r["doc_id"]]["log_likelihood"] == pytest.approx(brute_score(r["text"], net, counts, classes), rel=1e-5)
    # kept words outside memory are scored by a join: alike but for their classes, which are those of their ending
    monkeypatch.setattr(pl, "ALL_HELD", 3)
    monkeypatch.setattr(pl, "JOINED_SHARE", 0.5)
    few = pl.train(docs)
    assert few.rare is not None and 3 < len(few.ids) < len(model.ids)
    far = {r["doc_id"]: r["per_token"] for r in pl.score(docs, few).collect()}
    assert max(abs(far[i] - got[i]["per_token"]) for i in far) < 0.8 and abs(np.mean([far[i] - got[i]["per_token"] for i in far])) < 0.2


def test_probabilities_sum_to_one(docs):
    """Over held words, kept ones that are not held, and the spellings of all others, given any window."""
    pl = pseudo_likelihood
    model = pl.train(docs)
    flat = np.array([0, 0, 5, 9, 5000, 0, 0])
    p = model.gate.weights(flat, np.array([2, 3, 4]))
    assert p.sum(axis=1) == pytest.approx(1, abs=1e-5) and model.shares.sum(axis=0) == pytest.approx(1, abs=1e-4)
    assert (p @ model.shares.T).sum(axis=1) == pytest.approx(1, abs=1e-4)
    assert np.abs(model.other + pl.SPELLING_BITS * np.log(2)).max() < 1e-9  # nothing is kept that is not held: other words share all of it


def test_context_tells_more_than_frequency():
    """Held out, the window adds most of a nat to the frequencies of the same words; without it, or with a wrong one, nothing."""
    pl = pseudo_likelihood
    import pyarrow.parquet as pq

    texts = [t for t in pq.read_table("/root/testdata/sf0.1/documents.parquet", columns=["text"]).column(0).to_pylist() if t and len(t) < 20_000]
    random.Random(3).shuffle(texts)
    net = pl.fit_network(texts[:2500])
    gate = net.folded()
    lay = lambda ts: pl.laid_out([np.array([net.input(w) for w in pl.tokens(t)], np.int64) for t in ts])
    (flat, at), (held, places) = lay(texts[:2500]), lay(texts[2500:3000])
    n = len(net.left)
    p = gate.weights(flat, at)
    shares = np.stack([np.bincount(flat[at], p[:, k], n) for k in range(pl.CLASSES)], axis=1) + 1 / n
    shares /= shares.sum(axis=0)
    plain = np.bincount(flat[at], minlength=n) + 1.0
    score = lambda x, y: np.log((gate.weights(x, y) * shares[held[places]]).sum(axis=1)).mean()
    unigram = np.log(plain / plain.sum())[held[places]].mean()
    shuffled = held.copy()
    shuffled[places] = np.random.default_rng(1).permutation(held[places])
    assert score(held, places) > unigram + 0.8 and score(shuffled, places) < unigram


def test_op5_does_not_depend_on_partitions(spark, small):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    found = []
    for n in (1, 16):
        df = docs.repartition(n)
        found.append(sorted(tuple(r) for r in pseudo_likelihood.score(df, pseudo_likelihood.train(df)).collect()))
    assert found[0] == found[1]


def test_op5_on_odd_rows(spark, odd, none, docs):
    pl = pseudo_likelihood
    model = pl.train(docs)
    rows = {r["doc_id"]: r for r in pl.score(odd, model).collect()}
    assert rows[2]["n_tokens"] == rows[3]["n_tokens"] == 0 and rows[2]["log_likelihood"] == rows[3]["log_likelihood"] == 0
    assert rows[5]["log_likelihood"] == rows[6]["log_likelihood"] == rows[7]["log_likelihood"]
    assert pl.score(odd, model).count() == len(ROWS) and pl.score(none, model).count() == 0
    untrained = pl.train(none)
    assert not len(untrained.ids) and pl.score(odd, untrained).count() == len(ROWS) and pl.train(odd).rare is None
    mean = lambda m: pl.score(docs, m).agg(F.sum("log_likelihood") / F.sum("n_tokens")).first()[0]
    assert mean(model) > mean(untrained) + 5
    copies = docs.limit(3).withColumn("x", F.explode(F.sequence(F.lit(1), F.lit(400)))).drop("x").unionByName(docs)
    assert len(pl.sample(copies)) == len(pl.sample(docs)) and len(pl.sample(docs, 10)) <= 15


def test_op5_network_is_fitted_on_all_texts(spark, monkeypatch):
    """Also on long texts, and in many shards: whatever the partitions, and about as well as in one stretch."""
    pl = pseudo_likelihood
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    docs = docs.unionByName(spark.createDataFrame([(-1, "longtext wordtwo other " * 4000)], "doc_id long, text string"))
    mean = lambda m: pl.score(docs, m).agg(F.sum("log_likelihood") / F.sum("n_tokens")).first()[0]
    whole = pl.train(docs)
    assert {"longtext", "wordtwo"} <= set(whole.gate.own)
    monkeypatch.setattr(pl, "SHARD_TOKENS", 100_000)
    parts = [pl.train(docs.repartition(n)) for n in (1, 7)]
    assert all((getattr(parts[0].gate, c) == getattr(parts[1].gate, c)).all() for c in ("left", "right", "bias"))
    assert parts[0].gate.own == whole.gate.own and (parts[0].gate.left != whole.gate.left).any()
    assert mean(parts[0]) > mean(whole) - 0.2


def test_op5_scores_words_and_not_their_endings(spark):
    """A junk word that ends like a frequent one is unlikely; what occurs twice is told from what occurs once."""
    corpus = spark.createDataFrame([(k, "the cat saw the dog and the bird") for k in range(200)] + [(k, "a xothe came by") for k in range(200, 203)] + [(300, "zquthe")], "doc_id long, text string").repartition(2)
    asked = spark.createDataFrame([(1, "cat saw the dog"), (2, "cat saw zquthe dog"), (3, "cat saw xothe dog"), (4, ""), (5, None)], "doc_id long, text string")
    got = {r["doc_id"]: r["log_likelihood"] for r in pseudo_likelihood.score(asked, pseudo_likelihood.train(corpus)).collect()}
    assert got[1] > got[3] + 3 and got[3] > got[2] + 10 and got[4] == got[5] == 0


def test_samples_are_bounded_before_they_are_collected(spark, monkeypatch):
    """One id, or one text, on many rows counts once; no language is left out silently."""
    rows = [(7, f"the cat {k}", "en") for k in range(300)] + [(None, "le chat", "fr")] * 200 + [(k, f"die katze {k}", "de") for k in range(40)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string").repartition(3)
    texts, langs = language_id.training_sample(df, F.lit(True), per_language=50)
    assert {x: langs.count(x) for x in set(langs)} == {"en": 50, "fr": 1, "de": 40} and len(set(texts)) == len(texts)
    assert (texts, langs) == language_id.training_sample(df.repartition(5), F.lit(True), per_language=50)
    monkeypatch.setattr(language_id, "MOST_LANGUAGES", 2)
    with pytest.raises(ValueError):
        language_id.training_sample(df, F.lit(True))
    assert len(toxicity_pu._first_texts(df, 20, 0.5)) == 20 and len(toxicity_pu._first_texts(df.where("lang = 'fr'"), 20, 1.0)) == 1
    want = {w: sum(w in t.split() for _, t, _ in rows) for w in ("cat", "katze", "chat")}
    assert toxicity_pu.word_documents(df, {*want, "none"}) == want


def brute_duels(model, text):
    """Family, then language, by counting duels one by one over a dense vector."""
    x = language_id.vector(text)

    def best(d):
        won = {c: [0, 0.0] for c in d.classes}
        for (i, j), w, b in zip(d.pairs, d.weights, d.bias):
            m = float((w.astype(float) * x).sum() + b)
            won[d.classes[i if m >= 0 else j]][0] += 1
            won[d.classes[i]][1] += m
            won[d.classes[j]][1] -= m
        return max(d.classes, key=lambda c: won[c])

    return best(model.within[best(model.families)])


def test_op4_and_op6_against_brute_force(spark, docs):
    rows = docs.collect()
    model = language_id.train(docs)
    got = {r["doc_id"]: r["lang_pred"] for r in language_id.identify(docs, model).collect()}
    assert all(got[r["doc_id"]] == brute_duels(model, r["text"]) for r in rows if r["text"])
    toxic = toxicity_pu.ToxicModel({"the": 0, "cat": 1}, np.array([0.25, -1.5]), 0.1)
    for r in toxicity_pu.score(docs, toxic).collect():
        words = set(re.findall(r"[^\W\d_]+", next(x["text"] for x in rows if x["doc_id"] == r["doc_id"]).lower()))
        assert r["score"] == pytest.approx(1 / (1 + np.exp(-(0.1 + 0.25 * ("the" in words) - 1.5 * ("cat" in words)))))


def test_op6_steps_are_those_of_the_corrected_risk():
    """The direction of a step is the numeric gradient of the risk, or of the negatives' risk where that is below zero."""
    rng = np.random.default_rng(2)
    positive = [{w for w in "abcd" if rng.random() < 0.6} for _ in range(40)]
    unlabelled = [{w for w in "abcd" if rng.random() < 0.3} for _ in range(90)]
    model = toxicity_pu.fit(positive, unlabelled, list("abcd"), 0.2, steps=3000, rate=0.01, l1=0.0)
    xp, xu = toxicity_pu._design(positive, dict(zip("abcd", range(4)))), toxicity_pu._design(unlabelled, dict(zip("abcd", range(4))))
    w = np.array([model.weights[model.index[c]] if c in model.index else 0.0 for c in "abcd"] + [model.bias])

    def risk(w):
        a, b = toxicity_pu.nn_pu_risk(xp @ w[:-1] + w[-1], xu @ w[:-1] + w[-1], 0.2)
        return a + max(0.0, b)

    best = risk(w)
    assert all(risk(w + d) > best - 2e-3 for d in rng.standard_normal((200, 5)) * 0.05)


def test_nn_pu_risk_is_the_corrected_one():
    zp, zu = np.array([2.0, -1.0]), np.array([0.5, -0.5, 1.5])
    loss = lambda z, y: np.log1p(np.exp(-y * z)).mean()
    p, n = toxicity_pu.nn_pu_risk(zp, zu, 0.3)
    assert p == pytest.approx(0.3 * loss(zp, 1)) and n == pytest.approx(loss(zu, -1) - 0.3 * loss(zp, -1))


def test_op6_learns_and_holds_out(spark, odd, none):
    d, labels = (spark.read.parquet(f"/root/testdata/sf0.1/{t}.parquet") for t in ("documents", "labels"))
    model = toxicity_pu.train(d, labels, toxicity_pu.fold(5) != 0)
    rows = toxicity_pu.score(d, model).join(labels, "doc_id").collect()
    held = [r for r in rows if crc(r["doc_id"]) % 5 == 0]
    hit = [r["predicted"] for r in held if r["toxic"] == 1]
    clean = [r["predicted"] for r in held if r["toxic"] == 0]
    assert np.mean(hit) > 0.85 and np.mean(clean) < 0.02
    got = toxicity_pu.score(odd, model).collect()
    assert len(got) == len(ROWS) and all(0 <= r["score"] <= 1 and r["predicted"] == (r["score"] >= 0.5) for r in got)
    assert toxicity_pu.score(none, model).count() == 0
    blank = toxicity_pu.train(none, labels.where("false"))
    assert {r["predicted"] for r in toxicity_pu.score(odd, blank).collect()} == {0}


def brute_mix(rows, seed=11):
    import hashlib

    size = lambda t: len(re.findall(r"[^\x20\x09-\x0D]+", t or ""))
    names = sorted({s for _, _, s in rows if s is not None}) + ([None] if any(s is None for *_, s in rows) else [])
    total = {s: sum(size(t) for _, t, x in rows if x == s) for s in names}
    weight = {s: k % 3 + 1 for k, s in enumerate(names)}
    target, open_, left = {}, list(names), float(sum(total.values()))
    while open_:
        w = sum(weight[s] for s in open_)
        over = [s for s in open_ if left * weight[s] / w > 3 * total[s]]
        if not over:
            target |= {s: left * weight[s] / w for s in open_}
            break
        for s in over:
            target[s] = 3.0 * total[s]
            open_.remove(s)
        left = sum(total.values()) - sum(target.values())
    out = []
    for s in names:
        md5 = lambda x: hashlib.md5(x.encode()).hexdigest()
        mine = sorted((int(md5(f"{seed}:{'' if i is None else i}:{md5(t or '')}")[:15], 16), size(t), i is not None, i) for i, t, x in rows if x == s)
        budget, at = round(target[s]), 0
        passes = budget // total[s] if total[s] else 0
        rest = budget - passes * total[s]
        for _, z, _, i in mine:
            out.append((-1 if i is None else i, z, total[s], round(target[s], 6), passes * z + max(0, min(z, rest - at))))
            at += z
    return sorted(out)


@pytest.mark.parametrize("rows_per_range", [None, 2, 1])
def test_op7_against_brute_force(odd, none, docs, rows_per_range):
    for df in (odd, docs):
        rows = [(r["doc_id"], r["text"], r["source"]) for r in df.collect()]
        got = source_mix.mix(df, rows_per_range=rows_per_range).select(F.coalesce("doc_id", F.lit(-1)), "size", "source_size", F.round("target", 6), "taken")
        assert sorted(map(tuple, got.collect())) == brute_mix(rows)
    assert source_mix.mix(none).count() == 0


def test_equal_rows_are_many_documents(spark):
    """Ids that are null or repeat do not put their rows into one range, nor do equal rows; each is a document."""
    rows = [(None, f"text of {k} words" + " w" * (k % 5), "a") for k in range(300)] + [(7, "the same words again", "a")] * 500 + [(k, "other", "b") for k in range(9)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string").repartition(3)
    got = source_mix.mix(df, rows_per_range=20).select(F.coalesce("doc_id", F.lit(-1)), "size", "source_size", F.round("target", 6), "taken")
    assert sorted(map(tuple, got.collect())) == brute_mix(rows)
    keys = df.select(source_mix.random_key(F.col("doc_id"), F.col("text"), 11).alias("k"))
    assert keys.distinct().count() >= 300
    mixed = source_mix.mixed_documents(df)
    assert mixed.select(F.sum(source_mix.word_count(F.col("text")))).first()[0] == sum(r[-1] for r in brute_mix(rows))


def test_deep_trees_of_sums(spark):
    rows = spark.range(3000).select((F.col("id") % 2).cast("int").alias("sid"), F.pmod(F.xxhash64("id"), F.lit(1 << 18)).alias("bucket"), (F.col("id") % 7).alias("z")).groupBy("sid", "bucket").agg(F.sum("z").alias("z"))
    got = sorted((r["sid"], r["bucket"], r["before"]) for r in source_mix._before(rows, 18).collect())
    want, at = [], {0: 0, 1: 0}
    for s, b, z in sorted((r["sid"], r["bucket"], r["z"]) for r in rows.collect()):
        want.append((s, b, at[s]))
        at[s] += z
    assert got == want


def test_mixed_documents_hold_what_is_taken(odd, none, docs):
    for df in (odd, docs):
        mixed = source_mix.mixed_documents(df)
        assert mixed.columns == df.columns
        taken = source_mix.mix(df).agg(F.sum("taken")).first()[0]
        words = mixed.select(F.sum(source_mix.word_count(F.col("text")))).first()[0]
        assert words == taken
    assert source_mix.mixed_documents(none).count() == 0


def test_pipeline_against_its_stages_by_hand(spark, small, tmp_path):
    """Every stage takes all its predecessor kept; its decisions are those of brute force."""
    import corpus_pipeline
    from tests.llm.test_dedup import brute_fingerprint, brute_lines, union

    from grovewalk.llm import bpe_codec
    from grovewalk.llm.queries import tokenizer_path

    docs = spark.read.parquet(f"{small}/documents.parquet")
    rows = [(r["doc_id"], r["text"], r["source"]) for r in docs.collect() if r["text"] and any(map(str.isalpha, r["text"]))]
    clean = brute_lines([(i, t) for i, t, _ in rows], passages=True)
    rows = [(i, clean[i, t], s) for i, t, s in rows]
    fp = {i: brute_fingerprint(t) for i, t, _ in rows}
    group = union([(a, b) for a in fp for b in fp if (fp[a] ^ fp[b]).bit_count() <= 3], fp)
    rows = [r for r in rows if group[r[0]] == r[0]]
    took = {i: (z, k) for i, z, _, _, k in brute_mix(rows)}
    want = []
    codec = bpe_codec.PairIndexBpe(bpe_codec.read_spec(tokenizer_path()))
    for i, t, _ in rows:
        z, k = took[i]
        while k > 0:
            if k >= z:
                part = t
            else:
                part = "".join(re.findall(r"[\x20\x09-\x0D]*[^\x20\x09-\x0D]+", t)[:k])
            want.append((i, len(codec.encode_batch([part])[0])))
            k -= z
    got = sorted((r["doc_id"], r["n_tokens"]) for r in corpus_pipeline.run(spark, small).collect())
    assert got == sorted(want)
    assert len(corpus_pipeline.STAGES) == 5 and corpus_pipeline.ORACLE_SQL is None


def test_stages_take_odd_and_empty_rows(spark, odd, none, small):
    import corpus_pipeline

    for df in (odd, none):
        for name, stage in corpus_pipeline.STAGES:
            out = stage(spark, df, small)
            assert name and out.count() >= 0
            if name != corpus_pipeline.STAGES[-1][0]:
                assert out.columns == df.columns


def test_op5_words_are_looked_up_once(monkeypatch):
    """A worker's words are looked up in the model when they are first met, not again with every group of documents."""
    pl = pseudo_likelihood
    looked, rows = [], pl.Model.rows
    monkeypatch.setattr(pl.Model, "rows", lambda self, ids: looked.append(len(ids)) or rows(self, ids))
    gate = pl.WindowNetwork.start(["cat", "dog"]).folded()
    model, number = pl.Model(gate, np.array([pl.word_id("cat")]), np.full((1 + pl.ENDINGS, pl.CLASSES), 0.1, np.float32)), pl.Numbering(gate)
    found = [model.log_probability(number, *pl.laid_out([number(t)])) for t in ("the cat sat", "a dog sat", "the cat sat")]
    assert sum(looked) == 1 + len({"the", "cat", "sat", "a", "dog"})
    assert (found[0][0] == found[2][0]).all() and found[0][1].tolist() == [False, True, False]


def test_op5_counts_do_not_depend_on_blocks(spark, monkeypatch):
    """Small blocks and large ones give the same counts, to the last one."""
    pl = pseudo_likelihood
    docs = spark.createDataFrame([(k, f"the cat w{k % 7} saw w{k % 11} and {k}") for k in range(300)], "doc_id long, text string").repartition(2)
    gate, found = pl.WindowNetwork.start(["the", "cat"]).folded(), []
    for n in (50, 2_000_000):
        monkeypatch.setattr(pl, "BLOCK_TOKENS", n)
        counts = pl._blocks(docs).mapInArrow(pl._counter(spark.sparkContext.broadcast(gate)), ", ".join(f"{c} long" for c in ("id", "n", *(f"c{k}" for k in range(pl.CLASSES)))))
        found.append(sorted(tuple(r) for r in counts.groupBy("id").agg(*[F.sum(c) for c in counts.columns[1:]]).collect()))
    assert found[0] == found[1] and sum(r[1] for r in found[0]) == 300 * 7


def test_language_machines_take_no_copy_of_the_sample():
    """A duel holds a step's rows only, and is what it would be on a copy of its own rows."""
    import tracemalloc

    rng = np.random.default_rng(5)
    x, y = rng.random((1200, 4096), np.float32), np.array(["de", "en", "fr"] * 400, object)
    tracemalloc.start()
    got = language_id.Duels.train(x, y, np.flatnonzero(y != "fr"))
    most = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    mine = y != "fr"
    w, b = language_id.train_svm(x[mine], np.where(y[mine] == "de", 1, -1).astype(np.float32))
    assert (got.weights[0] == w).all() and got.bias[0] == b and most < x.nbytes / 3


def test_op5_words_outside_memory_have_their_own_classes(spark, docs, monkeypatch):
    """What is looked up by a join scores as it does in memory: by the words' own counts, each token in its window."""
    pl = pseudo_likelihood
    rows = lambda model: {r["doc_id"]: r["log_likelihood"] for r in pl.score(docs.repartition(3), model).collect()}
    whole = pl.train(docs)
    held = rows(whole)
    monkeypatch.setattr(pl, "ALL_HELD", 3)
    monkeypatch.setattr(pl, "JOINED_SHARE", 0.5)
    few = pl.train(docs)
    assert few.rare is not None and len(few.ids) < len(whole.ids) / 4
    assert (few.shares[-pl.ENDINGS :] == whole.shares[-pl.ENDINGS :]).all() and (few.totals == whole.totals).all()
    far = rows(few)
    assert all(far[i] == pytest.approx(held[i], abs=1e-4) for i in held) and any(held.values())

import duckdb
import numpy as np

from livejoin.llm import quality

SF = "/root/testdata/sf0.1"


def test_held_out_labels(spark):
    """The labels table takes no part in the fit."""
    got = quality.op10_weak_label_quality(spark, SF).toPandas().merge(duckdb.sql(f"SELECT doc_id, quality AS label FROM '{SF}/labels.parquet'").df(), on="doc_id")
    assert got[got.label == 1].kept.mean() > 0.99
    assert got[got.label == 0].kept.mean() < 0.1


def test_em_recovers_accuracies():
    rng = np.random.default_rng(1)
    good = rng.random(20_000) < 0.8
    rate = {True: [0.01, 0.02, 0.015, 0.01], False: [0.7, 0.8, 0.6, 0.9]}
    rows = ["".join("-" if rng.random() < rate[bool(g)][j] else "+" for j in range(4)) for g in good]
    patterns = sorted(set(rows))
    posterior, right = quality.estimate(patterns, [rows.count(p) for p in patterns])
    assert np.mean([(posterior[r] > 0.5) == g for r, g in zip(rows, good)]) > 0.98
    assert all(abs(a - b) < 0.03 for a, b in zip(list(right.values())[:4], [0.8 * (1 - x) + 0.2 * y for x, y in zip(rate[True], rate[False])]))


def test_odd_rows(spark):
    rows = [(1, None), (2, ""), (3, " \n"), (None, "The cat sat on the mat and it was not amused by this at all."), (5, "word " * 200_000), (6, "A fine text."), (6, "A fine text.")]
    docs = spark.createDataFrame([(i, t, "x") for i, t in rows], "doc_id long, text string, quality string")
    got = quality.classify(docs).collect()
    assert len(got) == len(rows) and not any(r.kept for r in got if r.doc_id in (1, 2, 3))
    assert quality.classify(docs.where("false")).count() == 0


def plain_votes(raw):
    """The labellers, one by one, by counting."""
    words = raw.lower().split()
    n = len(words)
    if not n:
        return "0" * 10
    count = lambda test: sum(1 for c in raw if test(c))
    symbols, upper, lower = count(lambda c: c in quality.SYMBOLS) / len(raw), count(lambda c: 65 <= c <= 90), count(lambda c: 97 <= c <= 122)
    again = sum(words[k] == words[k + 1] for k in range(n - 1)) / n
    dots, known, long = raw.count(b".") / n, sum(w in quality.COMMON for w in words) / n, (len(raw) - n) / n
    ends, kinds, enough = sum(w[-1] in quality.SYMBOLS for w in words) / n, len(set(words)), n >= 8
    said = [
        (symbols > 0.04, symbols < 0.01), (upper / max(1, upper + lower) > 0.5, upper / max(1, upper + lower) < 0.2), (enough and again > 0.25, enough and again < 0.1),
        (n >= 40 and dots < 0.01, enough and 0.02 < dots < 0.5), (n >= 40 and known < 0.03, enough and known > 0.12), (enough and raw.count(b"|") / n > 0.2, enough and raw.count(b"|") == 0),
        (long > 14, enough and 2 < long < 10), (enough and raw.count(b"!!") / n > 0.2, enough and raw.count(b"!!") == 0), (enough and ends > 0.2, enough and ends < 0.05),
        (enough and kinds < 1.5 * n**0.5, enough and kinds > 3 * n**0.5),
    ]
    return "".join("-" if bad else "+" if good else "0" for bad, good in said)


def plain_posterior(patterns):
    """Expectation-maximisation in loops over documents rather than patterns."""
    good = [[0.95, 0.5, 0.05][min(p.count("-"), 2)] for p in patterns]
    for _ in range(60):
        says = []
        for share in (good, [1 - g for g in good]):
            rates = []
            for j in range(10):
                plus, minus = (1 + sum(s for s, p in zip(share, patterns) if p[j] == v) for v in "+-")
                rates.append((plus / (plus + minus), minus / (plus + minus)))
            says.append(rates)
        says[0] = [(1 - min(m, quality.FALSE_ALARMS), min(m, quality.FALSE_ALARMS)) for _, m in says[0]]
        prior = min(0.99, max(0.01, sum(good) / len(good)))
        good = []
        for p in patterns:
            yes, no = prior, 1 - prior
            for j, v in enumerate(p):
                if v != "0":
                    yes, no = yes * says[0][j]["+-".index(v)], no * says[1][j]["+-".index(v)]
            good.append(yes / (yes + no))
    return good


def plain_scores(texts, target):
    """The scorer over sparse features, fitted and applied in loops."""
    rows = []
    for raw in texts:
        words, f = raw.split(), {}
        for w in words:
            for k in quality.word_features(w):
                f[k] = f.get(k, 0) + 1 / len(words)
        for a, b in zip(words, words[1:]):
            if a == b:
                k = quality.crc32(b"again") % quality.DIMENSIONS
                f[k] = f.get(k, 0) + 4 / len(words)
        rows.append(f)
    share = min(0.98, max(0.02, sum(target) / len(target)))
    each = [(0.5 / share if t > 0.5 else 0.5 / (1 - share)) / len(target) for t in target]
    weights, bias = {}, 0.0
    line = lambda f: sum(weights.get(k, 0.0) * x for k, x in f.items()) + bias
    for _ in range(400):
        errors = [(1 / (1 + np.exp(-line(f))) - t) * e for f, t, e in zip(rows, target, each)]
        step = {}
        for f, e in zip(rows, errors):
            for k, x in f.items():
                step[k] = step.get(k, 0.0) + x * e
        weights = {k: weights.get(k, 0.0) - 4.0 * (step[k] + 1e-4 * weights.get(k, 0.0)) for k in step}
        bias -= 4.0 * sum(errors)
    return [1 / (1 + np.exp(-line(f) * n / (n + quality.SHRINK))) if (n := len(t.split())) else 0.0 for f, t in zip(rows, texts)]


def test_posterior_and_score_equal_plain_loops(spark):
    texts = [x[0] for x in duckdb.sql("SELECT text FROM '/root/testdata/sf0.001/documents.parquet' WHERE length(text) < 1500 ORDER BY doc_id").fetchall()][:80]
    texts += ["# $ % & * | ~ ^ junk " * k for k in (3, 9)] + ["BUY NOW!! " * 12, "same same same same same same same same same", "", "  "]
    texts = list(dict.fromkeys(texts))
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r.doc_id: r for r in quality.classify(docs, sample_rows=10_000).collect()}
    raws = [t.encode() for t in texts]
    patterns = [plain_votes(r) for r in raws]
    assert patterns == [quality.votes(r) for r in raws]
    posterior = plain_posterior(patterns)
    scores = plain_scores(raws, posterior)
    for k, raw in enumerate(raws):
        if raw.split():
            assert abs(got[k].weak_label - posterior[k]) < 1e-6
        assert abs(got[k].quality - scores[k]) < 2e-3, (k, got[k].quality, scores[k])


def test_ties_at_the_edge_of_the_sample(spark):
    """Texts are told apart by their hash, equal texts are one: the sample has so many texts at most, whatever the order of rows."""
    rows = [(k, f"text number {k % 7} and nothing else in it today, nor tomorrow.") for k in range(70)]
    first = {r.doc_id: r.quality for r in quality.classify(spark.createDataFrame(rows, "doc_id long, text string"), sample_rows=3).collect()}
    again = {r.doc_id: r.quality for r in quality.classify(spark.createDataFrame(rows[::-1], "doc_id long, text string").repartition(5), sample_rows=3).collect()}
    assert all(abs(first[k] - again[k]) < 1e-5 for k in first) and all(first[k] == first[k % 7] for k in first)

"""Quality verdicts, personal-data columns and the classifier's fit against plain versions written anew here."""

import hashlib
import math
import random
import re

import numpy as np

from corekb.llm import classifier, mixing, pii, quality_rules

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def corpus():
    rng = random.Random(23)
    vocabulary = ["".join(rng.choice("abcdefghé") for _ in range(rng.randint(3, 9))) for _ in range(400)]
    prose = lambda n: " ".join(rng.choice(vocabulary) for _ in range(n))
    out = {0: None, 1: "", 2: " \t\n ", 3: "one", 4: "x " * 49, 5: "a b c " * 40}
    for k in range(6, 120):
        out[k] = prose(rng.randint(40, 160))
    for k in range(120, 150):
        out[k] = " ".join(w + rng.choice(["#", "$$", "|", ""]) for w in prose(90).split())
    for k in range(150, 165):
        out[k] = prose(80).upper() + "!" * rng.randint(0, 60)
    for k in range(165, 180):
        line = prose(6)
        out[k] = "\n".join([line] * 5 + [prose(9) for _ in range(8)])
    return out


def plain_features(text):
    t = text or ""
    words = WORD.findall(t)
    windows: dict = {}
    for k in range(len(words) - 2):
        windows.setdefault(tuple(words[k : k + 3]), []).append(k)
    covered = {p + s for at in windows.values() if len(at) > 1 for p in at for s in range(3)}
    lines = [x for x in t.split("\n") if WORD.search(x)]
    chars = sum(map(len, words))
    letters = sum(c.isalpha() if ord(c) < 128 else True for c in t if not re.match(r"[\x20\x09-\x0D]", c))
    upper = sum("A" <= c <= "Z" for c in t)
    return {
        "n_words": len(words), "word_chars": chars, "n_symbols": sum(c in "#*$%&|<>" for c in t), "n_dup_lines": len(lines) - len(set(lines)),
        "n_repeat_words": len(covered), "n_lines": len(lines), "n_bangs": t.count("!"), "n_upper": upper, "n_letters": letters,
    }


def plain_votes(f):
    words, chars, lines = max(f["n_words"], 1), max(f["word_chars"], 1), max(f["n_lines"], 1)
    vote = lambda x, good, bad: -1 if x > bad else 1 if x <= good else 0
    length = chars / words
    return (
        vote(f["n_symbols"] / chars, 0.01, 0.06), vote(1 - f["n_letters"] / chars, 0.08, 0.12), vote(f["n_upper"] / chars, 0.15, 0.30),
        vote(f["n_bangs"] / words, 0.05, 0.20), vote(f["n_repeat_words"] / words, 0.15, 0.30), vote(f["n_dup_lines"] / lines, 0.15, 0.35),
        -1 if length < 2 or length > 14 else 1 if 3 <= length <= 10 else 0,
    )


def plain_em(votes, rounds=50):
    """Expectation maximisation document by document."""
    v = np.array(votes)
    good = np.where((v > -1).all(axis=1), 0.95, 0.1)
    for _ in range(rounds):
        prior = (good.sum() + 1) / (len(v) + 2)
        z = np.full(len(v), math.log(prior / (1 - prior)))
        for r in range(v.shape[1]):
            for x in (-1, 0, 1):
                of = v[:, r] == x
                bad, fine = (quality_rules.BELIEF_ROWS * b for b in quality_rules.BELIEF[x])
                p_good = (good[of].sum() + fine) / (good.sum() + quality_rules.BELIEF_ROWS)
                p_bad = ((1 - good)[of].sum() + bad) / ((1 - good).sum() + quality_rules.BELIEF_ROWS)
                z[of] += math.log(p_good) - math.log(p_bad)
        good = 1 / (1 + np.exp(-np.clip(z, -60, 60)))
    return good


def test_quality_verdicts(spark):
    texts = corpus()
    twice = next(k for k in texts if k > 5 and len(texts[k].split()) >= 50)
    docs = spark.createDataFrame([(k, t, k) for k, t in texts.items()] + [(twice, texts[twice], 0)], "doc_id long, text string, n_words long")
    got = {r.doc_id: r for r in quality_rules.judge(docs).collect()}
    plain = {k: plain_features(t) for k, t in texts.items()}
    failed = {k: f["n_words"] < 50 or 100 * f["n_repeat_words"] > 50 * f["n_words"] for k, f in plain.items()}
    rows = [k for k in texts if not failed[k]] + [twice]
    p_good = dict(zip(rows, plain_em([plain_votes(plain[k]) for k in rows]), strict=True))
    for k in texts:
        for c in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"):
            assert got[k][c] == plain[k][c], (k, c)
        assert got[k].base_failed == failed[k]
        if not failed[k]:
            assert abs(got[k].p_good - p_good[k]) < 1e-6
        assert got[k].kept == (not failed[k] and p_good[k] >= 0.5)
    assert 40 < sum(r.kept for r in got.values()) < 170


def test_belief_weighs_nothing_on_a_corpus():
    counts = [((1, 1, 1), 90_000), ((-1, -1, 1), 8_000), ((1, 0, 1), 1_500), ((-1, 0, 1), 500)]
    with_belief = quality_rules.fit(counts)[1]
    old, quality_rules.BELIEF_ROWS = quality_rules.BELIEF_ROWS, 1e-6
    try:
        assert abs(quality_rules.fit(counts)[1] - with_belief) < 0.002
    finally:
        quality_rules.BELIEF_ROWS = old


def test_personal_data_columns(spark):
    rng = random.Random(31)
    texts = [None, "", "x@y.zz 1.2.3.4 +1 (743) 555-3824 4111 1111 1111 1111", "é 10.0.0.1, a@b.cc é a@b.cc"]
    texts += ["".join(rng.choice("a1.@+- 4(\n") for _ in range(300)) for _ in range(40)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r.doc_id: r for r in pii.find(docs).collect()}
    patterns = {
        "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
        "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
    }

    def valid(kind, s):
        digits = re.sub(r"[^0-9]", "", s)
        if kind == "ip":
            return all(int(x) <= 255 for x in s.split("."))
        if kind == "phone":
            return 10 <= len(digits) <= 15
        if kind == "card":
            doubled = [int(d) * (1 + k % 2) for k, d in enumerate(reversed(digits))]
            return 14 <= len(digits) <= 19 and sum(x - 9 * (x > 9) for x in doubled) % 10 == 0
        return True

    order = list(patterns)
    for k, t in enumerate(texts):
        found = sorted((m.start(), order.index(kind), m.end(), kind) for kind, p in patterns.items() for m in re.finditer(p, t or "") if valid(kind, m[0]))
        digest = ",".join(f"{kind}:{a}:{b}" for a, _, b, kind in found)
        assert got[k].base_sha256 == hashlib.sha256(digest.encode()).hexdigest()
        assert [got[k][f"n_{kind}"] for kind in order] == [sum(f[3] == kind for f in found) for kind in order]
        assert {x for x in digest.split(",") if x} <= set(got[k].spans.split(","))
        assert got[k].n_spans == len([x for x in got[k].spans.split(",") if x])


def test_dual_coordinate_descent_reaches_the_hinge_loss_optimum():
    """Against plain subgradient descent on the same objective."""
    rng = np.random.default_rng(5)
    x = rng.normal(size=(60, 5))
    y = np.where(x @ np.array([1.0, -2.0, 0.5, 0.0, 1.0]) + 0.3 * rng.normal(size=60) > 0, 1.0, -1.0)
    rows = [(np.arange(5), r) for r in x]
    w, b = classifier.descend(rows, y, 5, np.ones(60), epochs=2000)
    loss = lambda w, b: (w @ w + b * b) / 2 + np.maximum(0, 1 - y * (x @ w + b)).sum()
    v, c, best = np.zeros(5), 0.0, math.inf
    for k in range(1, 60001):
        active = y * (x @ v + c) < 1
        gw, gb = v - (y[active, None] * x[active]).sum(axis=0), c - y[active].sum()
        v, c = v - gw / (5 * k**0.75), c - gb / (5 * k**0.75)
        best = min(best, loss(v, c))
    assert loss(w, b) <= best + 1e-3


def test_scores_do_not_read_labels_of_held_out_rows(spark):
    rng = random.Random(3)
    good = [" ".join(rng.choice(["plain", "words", "of", "prose"]) for _ in range(40)) for _ in range(80)]
    bad = [" ".join(rng.choice(["PLAIN!!", "WORDS*"]) for _ in range(40)) for _ in range(80)]
    docs = spark.createDataFrame(list(enumerate(good + bad)), "doc_id long, text string")
    truth = [(k, int(k < 80)) for k in range(160)]
    held = {r[0] for r in docs.where(classifier.held_out()).select("doc_id").collect()}
    lied = [(k, 1 - q if k in held else q) for k, q in truth] + [(3, 0), (3, None)]
    a = classifier.score(docs, classifier.train(docs, spark.createDataFrame([t for t in truth if t[0] != 3], "doc_id long, quality int"))).collect()
    b = classifier.score(docs, classifier.train(docs, spark.createDataFrame(lied, "doc_id long, quality int"))).collect()
    assert [(r.doc_id, r.score) for r in a] == [(r.doc_id, r.score) for r in b] and held


def test_mix_of_rows_without_ids(spark):
    """A source whose rows all lack an id comes near its target; equal rows share their fate; reruns agree."""
    rng = random.Random(9)
    rows = [(None, " ".join(["w"] * rng.randint(1, 60)) + f" {k}", "a" if k % 3 else "b") for k in range(3000)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string")
    got = mixing.mix(docs).collect()
    for size in {r.source_size for r in got}:
        of = [r for r in got if r.source_size == size]
        assert abs(sum(r.taken for r in of) - of[0].target) <= 130
    assert sorted(map(str, got)) == sorted(map(str, mixing.mix(docs.repartition(5)).collect()))

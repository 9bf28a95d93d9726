"""The pipeline from end to end against a brute-force version of each stage, on its own input."""

import random
import re
from collections import Counter

import pytest

import corpus_pipeline
from corekb.llm import pii, quality_rules

WORD = re.compile(r"[^\x20\x09-\x0D]+")
COLUMNS = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="module")
def tables(spark, tmp_path_factory):
    rng = random.Random(17)
    vocabulary = ["".join(rng.choice("abcdefghilmnoprst") for _ in range(rng.randint(3, 9))) for _ in range(900)]
    prose = lambda n: " ".join(rng.choice(vocabulary) for _ in range(n))
    items = {f"i{k}": prose(40) for k in range(4)}
    texts = [prose(rng.randint(60, 300)) for _ in range(60)]
    texts += [texts[3], texts[3], " ".join(texts[4].split()[:-2]), texts[5] + " tail"]
    texts += [f"{prose(100)} {items['i1']} {prose(90)}", f"{prose(400)} {items['i2']}", f"{prose(1500)} {' '.join(items['i0'].split()[:14])}"]
    texts += [f"{prose(80)} mail a.b@c.example.com now {prose(5)}", "### $$$ " * 80, None, "", "too short", "na " * 200]
    rows = [(k, t, "en", f"s{k % 3}" if k % 7 else None, len(t or "")) for k, t in enumerate(texts)]
    rows += [rows[6], (None, texts[7] + " more", None, None, None), (None, prose(120), None, "s1", None)]
    sf_dir = str(tmp_path_factory.mktemp("sf"))
    spark.createDataFrame(rows, COLUMNS).repartition(3).write.parquet(f"{sf_dir}/documents.parquet")
    spark.createDataFrame(list(items.items()), "item_id string, text string").write.parquet(f"{sf_dir}/benchmark.parquet")
    return sf_dir, items


def shingles(text):
    w = WORD.findall((text or "").translate({c: c + 32 for c in range(65, 91)}))
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()


def contaminated(text, items):
    word = re.compile(rb"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    split = lambda t: word.findall(re.sub(rb"[A-Z]", lambda m: m[0].lower(), (t or "").encode()))
    windows = {tuple(w[k : k + 13]) for w in map(split, items.values()) for k in range(len(w) - 12)}
    w, hit = split(text), set()
    for k in range(len(w) - 12):
        if tuple(w[k : k + 13]) in windows:
            hit |= set(range(k, k + 13))
    return bool(hit) and 20 * len(hit) >= len(w)


def test_each_stage_does_what_it_says(spark, tables):
    sf_dir, items = tables
    docs, seen = spark.read.parquet(f"{sf_dir}/documents.parquet"), []
    for name, stage in corpus_pipeline.STAGES:
        before, out = Counter(map(tuple, docs.collect())), corpus_pipeline.staged(stage(spark, docs, sf_dir))
        after = Counter(map(tuple, out.collect()))
        seen.append(name)
        if name != "mixing":
            assert out.schema.simpleString() == docs.schema.simpleString()
        if name == "quality rules":
            kept = Counter({(r.doc_id, r.n_words): 1 for r in quality_rules.judge(docs).where("kept").collect()})
            assert Counter((r[0], len(WORD.findall(r[1] or ""))) for r in after).keys() == kept.keys()
            assert not any(r[1] in (None, "", "too short", "na " * 200, "### $$$ " * 80) for r in after)
            assert after <= before and sum(after.values()) >= 60
        elif name == "near duplicates":
            assert after <= before
            rows = sorted(before.elements(), key=str)
            sets, label = [shingles(r[1]) for r in rows], list(range(len(rows)))
            for a in range(len(rows)):
                for b in range(a):
                    if 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]) and sets[a]:
                        old, new = max(label[a], label[b]), min(label[a], label[b])
                        label = [new if x == old else x for x in label]
            left = Counter(label[rows.index(r)] for r in after.elements())
            assert set(left) == set(label) and all(n == 1 for n in left.values())
        elif name == "decontamination":
            assert after == Counter({r: n for r, n in before.items() if not contaminated(r[1], items)})
            assert sum(after.values()) < sum(before.values())
        elif name == "personal data":
            assert after == Counter((r[0], None if r[1] is None else pii.masked(r[1]), *r[2:]) for r in before.elements())
            assert not any("a.b@c.example.com" in (r[1] or "") for r in after)
        else:
            assert out.columns == [*docs.columns, "size", "taken"]
            size, taken = Counter(), Counter()
            for r in before.elements():
                size[r[3]] += len(WORD.findall(r[1] or ""))
            for r in after.elements():
                assert r[-2] == len(WORD.findall(r[1] or "")) and r[-1] in (r[-2], 2 * r[-2])
                taken[r[3]] += r[-1]
            longest = max(len(WORD.findall(r[1] or "")) for r in before)
            order = sorted(size, key=lambda s: (s is None, s or ""))
            weights, goal = {s: (3, 1, 2)[k % 3] for k, s in enumerate(order)}, dict.fromkeys(order, 0.0)
            full: set = set()
            while True:  # capped sources stop, the rest share what is left by weight
                left = 1.5 * sum(size.values()) - sum(2 * size[s] for s in full)
                weight = sum(weights[s] for s in order if s not in full)
                goal = {s: 2 * size[s] if s in full else left * weights[s] / weight for s in order}
                over = {s for s in order if goal[s] > 2 * size[s]}
                if not over:
                    break
                full |= over
            assert all(abs(taken[s] - goal[s]) <= 2 * longest for s in order)
        docs = out
    assert seen == ["quality rules", "near duplicates", "decontamination", "personal data", "mixing"]
    assert Counter(map(tuple, corpus_pipeline.run(spark, sf_dir).collect())) == after


def test_empty_tables(spark, tmp_path):
    spark.createDataFrame([], COLUMNS).write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([], "item_id string, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0

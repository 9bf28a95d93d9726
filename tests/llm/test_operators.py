"""Training-data operators against brute force on small tables with nulls, empty texts, ties, repeats and further columns."""

import hashlib
import random
import re
from collections import Counter

import numpy as np
import pytest

from corekb.llm import chat, classifier, decontamination, fm_dedup, lm_scoring, minhash, mixing, pii, quality_rules, suffix_dedup

WORD = re.compile(r"[^\x20\x09-\x0D]+")


@pytest.fixture(scope="module")
def texts():
    rng = random.Random(7)
    vocabulary = ["".join(rng.choice("abcdefghé") for _ in range(rng.randint(2, 9))) for _ in range(300)]
    prose = lambda n: " ".join(rng.choice(vocabulary) for _ in range(n))
    shared, other = prose(120), prose(70)
    out = {0: None, 1: "", 2: " \t\n ", 3: "one", 4: "One two\nOne two\nthree"}
    for k in range(5, 20):
        out[k] = prose(rng.randint(20, 400))
    for k in range(20, 26):
        out[k] = f"{prose(30)} {shared} {prose(rng.randint(0, 50))}"
    out[26] = out[27] = out[5]
    words = out[6].split(" ")
    out[28] = " ".join(words[:50] + ["changed"] + words[51:])
    out[29] = f"{other} {other}\n{other} x"
    out[30] = "na " * 900
    out[31] = prose(60).upper().replace(" ", "!! ") + "!!"
    out[32] = prose(30000)
    return out


def frame(spark, texts, extra=True):
    rows = [(k, t, f"s{k % 3}" if k % 4 else None, k, "x") for k, t in texts.items()]
    return spark.createDataFrame(rows, "doc_id long, text string, source string, n_words long, words string")


def empty(spark):
    return spark.createDataFrame([], "doc_id long, text string, source string, n_words long, words string")


def cut_repeated(data, length):
    """Brute force: of each text the bytes that windows found twice or more cover, as flags."""
    seen = Counter(b[p : p + length] for b in data.values() for p in range(len(b) - length + 1))
    flags = {}
    for k, b in data.items():
        flags[k] = gone = bytearray(len(b))
        for p in range(len(b) - length + 1):
            if seen[b[p : p + length]] > 1:
                gone[p : p + length] = b"\1" * length
    return flags


def hold_suffix_dedup(got, data, length):
    for k, gone in cut_repeated(data, length).items():
        b = data[k]
        kept = bytes(x for x, g in zip(b, gone, strict=True) if not g)
        assert (got[k].n_bytes, got[k].n_removed, got[k].kept) == (len(b), sum(gone), kept), k
        assert got[k].n_spans == len(re.findall(b"\1+", bytes(gone)))
        assert got[k].kept_sha256 == hashlib.sha256(kept).hexdigest()
        # What another text has long stretches of is reported, and nothing that stands alone.
        if any(k != o and b[p : p + length] in other for p in range(len(b) - length + 1) for o, other in data.items() if len(other) >= length):
            assert got[k].n_shared > 0
        if len(b) < length:
            assert got[k].n_shared == 0


def test_suffix_dedup(spark, texts):
    data = {k: (t or "").encode() for k, t in texts.items()}
    hold_suffix_dedup({r.doc_id: r for r in suffix_dedup.dedup(frame(spark, texts), 60, 8, 8).collect()}, data, 60)
    assert suffix_dedup.dedup(empty(spark)).count() == 0
    with pytest.raises(ValueError):
        suffix_dedup.dedup(empty(spark), 60, 20)


def test_suffix_dedup_at_production_length(spark, texts):
    """Passages of 399, 400 and 401 bytes, at both ends of texts, overlapping, periodic and in copies, at the registered length."""
    rng = random.Random(13)
    prose = lambda n: "".join(rng.choice("abcdefgh ") for _ in range(n))
    p, q = prose(1000), prose(1500)
    out = {k: t for k, t in texts.items() if k != 32}
    for k, n in enumerate((399, 400, 401, 460, 900)):
        out[100 + k] = prose(150) + p[:n] + prose(170)
        out[110 + k] = p[-n:] + prose(300)
        out[120 + k] = prose(300) + q[200 : 200 + n]
    out[130], out[131], out[132] = p, q, q
    out[133], out[134], out[135] = "x" * 400, "x" * 401, "x" * 3000
    out[136], out[137] = "ab" * 700, "é" * 450
    out[138] = prose(399)
    out[139] = out[138] + "z"
    data = {k: (t or "").encode() for k, t in out.items()}
    hold_suffix_dedup({r.doc_id: r for r in suffix_dedup.dedup(frame(spark, out)).collect()}, data, suffix_dedup.LENGTH)


@pytest.mark.parametrize("hot", [4000, 1])
def test_substring_dedup(spark, texts, hot, monkeypatch):
    monkeypatch.setattr(fm_dedup, "HOT", hot)
    got = {r.doc_id: r for r in fm_dedup.dedup(frame(spark, texts)).collect()}
    seen = set()
    for k in sorted(texts):
        words = WORD.findall(texts[k] or "")
        gone = [False] * len(words)
        for p in range(len(words) - 19):
            window = tuple(words[p : p + 20])
            if window in seen:
                gone[p : p + 20] = [True] * 20
            seen.add(window)
        kept = " ".join(w for w, g in zip(words, gone, strict=True) if not g).encode()
        assert (got[k].n_words, got[k].n_removed, got[k].kept) == (len(words), sum(gone), kept)
    assert fm_dedup.dedup(empty(spark)).count() == 0


def test_quality_features(spark, texts):
    got = {r.doc_id: r for r in quality_rules.judge(frame(spark, texts)).collect()}
    for k, t in texts.items():
        words = WORD.findall(t or "")
        windows = Counter(zip(words, words[1:], words[2:], strict=False))
        covered = {i + s for i in range(len(words) - 2) if windows[tuple(words[i : i + 3])] > 1 for s in range(3)}
        lines, repeated = set(), 0
        for line in (t or "").split("\n"):
            if WORD.search(line):
                repeated += line in lines
                lines.add(line)
        assert (got[k].n_words, got[k].word_chars, got[k].n_dup_lines, got[k].n_repeat_words) == (len(words), sum(map(len, words)), repeated, len(covered))
        assert not (got[k].base_failed and got[k].kept)
    assert got[10].kept and not got[30].kept
    kept = quality_rules.keep_good(frame(spark, texts))
    assert kept.columns == ["doc_id", "text", "source", "n_words", "words"]
    assert {r.doc_id for r in kept.collect()} == {k for k, r in got.items() if r.kept}
    assert quality_rules.judge(empty(spark)).count() == 0


def test_lm_scores_of_a_tiny_corpus(spark):
    docs = spark.createDataFrame([(1, "a b a b"), (2, "A c"), (3, None)], "doc_id long, text string")
    got = {r.doc_id: r for r in lm_scoring.score(docs).collect()}
    from math import isclose, log

    # Six words: a three times, b twice, c once; "a b" twice, all other pairs once.
    assert isclose(got[1].log_score, log(3 / 6) + log(2 / 3) + log(0.4 * 3 / 6) + log(2 / 3), abs_tol=1e-6)
    assert isclose(got[2].log_score, log(3 / 6) + log(0.4 * 1 / 6), abs_tol=1e-6)
    assert (got[3].n_tokens, got[3].log_score, got[3].mean_log_score) == (0, 0.0, None)
    assert lm_scoring.score(docs.limit(0)).count() == 0


def test_near_duplicates(spark, texts):
    low = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    sets = {}
    for k, t in texts.items():
        w = WORD.findall((t or "").translate(low))
        sets[k] = {tuple(w[i : i + 4]) for i in range(len(w) - 3)} if len(w) >= 4 else {tuple(w)} if w else set()
    label = {k: k for k in sets}
    for a in sets:
        for b in sets:
            if sets[a] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
                old, new = max(label[a], label[b]), min(label[a], label[b])
                label = {k: new if x == old else x for k, x in label.items()}
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in minhash.near_duplicates(frame(spark, texts)).collect()}
    assert got == {k: (len(sets[k]), label[k]) for k in sets}
    kept = minhash.keep_one(frame(spark, texts).union(frame(spark, {5: texts[5]})), width=4)
    assert Counter(r.doc_id for r in kept.collect()) == Counter(k for k in sets if label[k] == k)
    assert minhash.near_duplicates(empty(spark)).count() == 0


def test_sketches_leave_every_linked_pair():
    rng = np.random.default_rng(3)
    for size in (1, 4, 30, 300, 3000, 30000):
        for _ in range(20):
            common = rng.integers(0, 1 << 63, max(1, round(size * 8 / 9)), dtype=np.uint64) * np.uint64(2)
            spare = max(0, (len(common) // 4)) // 2
            sets = [np.unique(np.concatenate([common, rng.integers(0, 1 << 63, spare, dtype=np.uint64) * np.uint64(2) + np.uint64(k)])) for k in (0, 1)]
            row, names = np.repeat([0, 1], [len(x) for x in sets]), np.concatenate(sets)
            n, regs, bits = np.array([len(x) for x in sets]), minhash.registers(row, names, 2), minhash.parities(row, names, 2).view(np.uint64)
            assert np.bitwise_count(bits[0] ^ bits[1]).sum() <= len(np.setxor1d(*sets))
            assert minhash._near((n[:1], regs[:1], bits[:1]), (n[1:], regs[1:], bits[1:]), 80)[0].all()


def test_chains_behind_a_frequent_passage(spark):
    """Texts with a long passage in common that are not linked, and a chain of texts in which only neighbours are."""
    rng = random.Random(11)
    prose = lambda n: [f"w{rng.randrange(10**6)}" for _ in range(n)]
    passage, chain = prose(90), prose(160)
    out = {k: " ".join(passage + prose(24)) for k in range(60)}
    for k in range(60, 90):
        out[k] = " ".join(passage + chain)
        at = 90 + (k - 60) * 5 % 155
        chain[at - 90 : at - 85] = prose(5)
    sets = {k: {tuple(w[i : i + 4]) for i in range(len(w) - 3)} for k, w in ((k, t.split()) for k, t in out.items())}
    label = {k: k for k in sets}
    for a in sets:
        for b in sets:
            if 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
                old, new = max(label[a], label[b]), min(label[a], label[b])
                label = {k: new if x == old else x for k, x in label.items()}
    assert len(set(label.values())) == 61
    assert {r.doc_id: r.component_id for r in minhash.near_duplicates(frame(spark, out)).collect()} == label


def test_decontamination(spark, texts, monkeypatch):
    items = {"a": " ".join((texts[7] or "").split(" ")[3:30]), "b": "only four plain words", "c": None, "d": "...", "e": " ".join(texts[8].split(" ")[:13])}
    docs = texts | {40: "before only FOUR plain, words after", 41: "only four plain"}
    bench = spark.createDataFrame(list(items.items()), "item_id string, text string")
    word = re.compile(rb"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    split = lambda t: word.findall(re.sub(rb"[A-Z]", lambda m: m[0].lower(), (t or "").encode()))
    windows = {}
    for name, t in items.items():
        w = split(t)
        n = min(13, len(w))
        for k in range(len(w) - n + 1 if w else 0):
            windows.setdefault(tuple(w[k : k + n]), set()).add(name)

    def brute(t):
        w = split(t)
        hit, names = set(), set()
        for win, of in windows.items():
            for k in range(len(w) - len(win) + 1):
                if tuple(w[k : k + len(win)]) == win:
                    hit |= set(range(k, k + len(win)))
                    names |= of
        return len(w), len(hit), len(names), hashlib.sha256(",".join(sorted(names)).encode()).hexdigest()

    want = {k: brute(t) for k, t in docs.items() if k != 32}
    small = {k: t for k, t in docs.items() if k != 32}
    for block in (2_000_000, 3):
        monkeypatch.setattr(decontamination, "BLOCK_WORDS", block)
        got = {r.doc_id: (r.n_words, r.n_hit, r.n_items, r.items_sha256) for r in decontamination.judge(frame(spark, small), bench).collect()}
        assert got == want
    assert want[40][1] == 4 and want[41][1] == 0
    kept = {r.doc_id for r in decontamination.strip(frame(spark, small), bench).collect()}
    assert kept == {k for k, (n, hit, _, _) in want.items() if not (hit and 20 * hit >= n)}
    assert decontamination.judge(frame(spark, small), bench.limit(0)).where("n_hit > 0").count() == 0


def test_chat_collapse(spark):
    turns = [(1, 0, "u", "hi"), (1, 1, "a", "yes"), (2, 0, "u", "hi"), (2, 1, "a", "yes"), (2, 2, "u", "more"), (3, 0, "u", "hi"), (4, 0, "u", "hi"), (4, 1, "a", "no"), (5, 0, "u", "hi"), (5, 1, "a", "no"), (6, 0, None, None), (None, 0, "u", "alone"), (None, 1, "u", "alone"), (None, 0, "u", "other")]
    log = spark.createDataFrame(turns, "conv_id long, turn long, role string, text string")
    got = {(r.conv_id, r.n_turns, r.n_copies) for r in chat.collapse(log).collect()}
    assert got == {(2, 3, 1), (4, 2, 2), (6, 1, 1), (None, 1, 1), (None, 1, 2)}
    assert chat.collapse(log.limit(0)).count() == 0


def test_mix_meets_its_targets(spark):
    rng = random.Random(3)
    docs = [(k, "w " * rng.randint(0, 60), rng.choice(["a", "b", "c", None])) for k in range(3000)] + [(None, None, "a")]
    got = mixing.mix(spark.createDataFrame(docs, "doc_id long, text string, source string")).collect()
    targets, taken = {r.source_size: r.target for r in got}, Counter()
    for r in got:
        assert r.taken in (0, r.size, 2 * r.size)
        taken[r.source_size] += r.taken
    for size, target in targets.items():
        assert target <= 2 * size + 1e-6 and abs(taken[size] - target) <= 130
    assert abs(sum(targets.values()) - 1.5 * sum(r.size for r in got)) < 1e-3
    assert mixing.mix(empty(spark)).count() == 0


PII_TEXT = "Mail a.b@c.example.com, x@y z@@w.de 1.2.3.4.5.6.7.8 999.1.1.1 card 4111 1111 1111 1111 or 4111111111111112; call +1 (743) 555-3824 +12. token = \"24be64439e3e49cf\" at ftp://me:pw@host.org/x IBAN DE89 3704 0044 0532 0130 00."


def test_personal_data(spark, texts):
    rng = random.Random(5)
    samples = [PII_TEXT, "", "é" * 5 + PII_TEXT] + ["".join(rng.choice("a1.@+- 4(") for _ in range(400)) for _ in range(60)]
    for t in samples:
        want = [(m.start(), m.end(), "email") for m in pii.EMAIL.finditer(t)]
        want += [(m.start(), m.end(), "ip") for m in pii.IP.finditer(t) if all(int(x) <= 255 for x in m[0].split("."))]
        for m in pii.CARD.finditer(t):
            digits = re.sub("[ -]", "", m[0])
            if 14 <= len(digits) <= 19 and pii.luhn(digits):
                want.append((m.start(), m.end(), "card"))
        want += [(m.start(), m.end(), "phone") for m in pii.PHONE.finditer(t) if 10 <= len(re.sub("[^0-9]", "", m[0])) <= 15]
        assert sorted(s for s in pii.spans(t) if s[2] in pii.BASE) == sorted(want)
    kinds = Counter(k for _, _, k in pii.spans(PII_TEXT))
    assert kinds["secret"] == 1 and kinds["url"] == 1 and kinds["iban"] == 1
    assert "@" not in pii.masked("a@b.cc") and pii.masked("plain") == "plain"
    assert pii.find(frame(spark, texts)).count() == len(texts)
    assert pii.redact(frame(spark, texts)).columns == ["doc_id", "text", "source", "n_words", "words"]
    assert pii.find(empty(spark)).count() == 0


def test_classifier_learns_and_handles_edges(spark):
    rng = random.Random(1)
    good = [" ".join(rng.choice(["plain", "words", "of", "prose", "here"]) for _ in range(60)) for _ in range(120)]
    bad = [" ".join(rng.choice(["PLAIN!!", "WORDS***", "OF$$$"]) for _ in range(60)) for _ in range(120)]
    docs = spark.createDataFrame([(k, t) for k, t in enumerate(good + bad)] + [(900, None), (901, "")], "doc_id long, text string")
    labels = spark.createDataFrame([(k, int(k < 120), 0) for k in range(240)] + [(901, None, None)], "doc_id long, quality int, toxic int")
    got = {r.doc_id: r for r in classifier.score(docs, classifier.train(docs, labels)).collect()}
    held = [r for r in got.values() if r.held_out and r.doc_id < 240]
    assert held and all(r.predicted == int(r.doc_id < 120) for r in held)
    assert all(0 <= r.score <= 1 for r in got.values())
    assert classifier.score(docs, classifier.train(docs, labels.limit(0))).first().score == 0.5

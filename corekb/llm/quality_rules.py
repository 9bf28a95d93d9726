"""Quality rules by weak supervision, in DataFrame functions alone.

Rules vote for (1) or against (-1) a document or abstain (0). Their vote patterns are counted over the
whole table (at most 3**rules patterns, whatever the table's size); expectation maximisation on those
counts estimates how often each rule votes how for good and for bad documents, and each document gets
the posterior probability of being good. A document is kept when that probability reaches `keep_at`.

Defined cases: a null or blank text has no words and fails the base rule; repeated rows get equal
results; an empty table gives no rows; further columns are ignored.
"""

from __future__ import annotations

import math
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from corekb.llm.common import BLANKS, staged, text_of, words_array

#: Fixed value: the characters that count as symbols.
SYMBOLS = "#*$%&|<>"
#: Fixed value: ASCII characters that are no letters.
NO_LETTERS = "".join(chr(c) for c in range(0x21, 0x7F) if not chr(c).isalpha()) + BLANKS
PLACE_BITS = 26
#: What is believed of any rule before counting: shares of the votes -1, 0, 1 for bad and for good documents, and how many
#: documents that belief is worth, whatever the number counted.
BELIEF = {-1: (0.35, 0.01), 0: (0.25, 0.09), 1: (0.40, 0.90)}
BELIEF_ROWS = 10
RULES = ("symbols", "letters", "capitals", "bangs", "repeats", "lines", "word_length")


def features(docs: DataFrame, whole: bool = False) -> DataFrame:
    """doc_id (or the whole row, as the struct `row`) and what the rules look at: counts of words, characters, symbols, repeats."""
    keep = ["row" if whole else "doc_id"]
    rows = docs.select(F.struct(*[docs[c] for c in docs.columns]).alias("row"), "text") if whole else docs
    base = rows.select(*keep, text_of().alias("text")).withColumn("words", words_array(F.col("text")))
    mask = (1 << PLACE_BITS) - 1
    # Each three-word window is one long: leading bits of its hash, then its place. Sorted, equal windows are neighbours;
    # neighbours of equal hash are compared word by word.
    window = lambda i: F.xxhash64(F.get("words", i), F.get("words", i + 1), F.get("words", i + 2)).bitwiseAND(F.lit(~mask)).bitwiseOR(i.cast("long"))
    n = F.size("words")
    base = base.select(
        *keep, "words", n.cast("long").alias("n_words"),
        F.length(F.translate("text", BLANKS, "")).cast("long").alias("word_chars"),
        (F.length("text") - F.length(F.translate("text", SYMBOLS, ""))).cast("long").alias("n_symbols"),
        F.filter(F.split("text", "\n"), lambda x: F.trim(x, F.lit(BLANKS)) != "").alias("lines"),
        F.length(F.regexp_replace("text", r"[^A-Z]+", "")).cast("long").alias("n_upper"),
        (F.length("text") - F.length(F.translate("text", "!", ""))).cast("long").alias("n_bangs"),
        F.length(F.translate("text", NO_LETTERS, "")).cast("long").alias("n_letters"),
        F.when(n >= 3, F.sort_array(F.transform(F.sequence(F.lit(0), n - 3), window))).otherwise(F.array().cast("array<bigint>")).alias("sorted"),
    )

    def same(x: Column, y: Column) -> Column:
        i, j = (x.bitwiseAND(F.lit(mask))).cast("int"), (y.bitwiseAND(F.lit(mask))).cast("int")
        alike = F.shiftright(x, PLACE_BITS) == F.shiftright(y, PLACE_BITS)
        for k in range(3):
            alike = alike & (F.get("words", i + k) == F.get("words", j + k))
        return F.coalesce(alike, F.lit(False))

    twice = F.filter("sorted", lambda x, k: same(x, F.get("sorted", k + 1)) | same(x, F.get("sorted", k - 1)))
    base = base.select(
        *keep, "n_words", "word_chars", "n_symbols", "n_upper", "n_bangs", "n_letters", F.size("lines").cast("long").alias("n_lines"),
        (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"),
        F.sort_array(F.transform(twice, lambda x: x.bitwiseAND(F.lit(mask)))).alias("places"),
    )
    covered = F.aggregate(
        "places",
        F.struct(F.lit(-3).cast("long").alias("last"), F.lit(0).cast("long").alias("n")),
        lambda acc, x: F.struct(x.alias("last"), (acc["n"] + F.least(F.lit(3).cast("long"), x - acc["last"])).alias("n")),
        lambda acc: acc["n"],
    )
    return base.withColumn("n_repeat_words", covered).drop("places")


def base_failed() -> Column:
    return (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))


def votes() -> dict[str, Column]:
    """Each rule's vote: -1, 0 or 1."""
    words, chars, lines = F.greatest(F.col("n_words"), F.lit(1)), F.greatest(F.col("word_chars"), F.lit(1)), F.greatest(F.col("n_lines"), F.lit(1))

    def vote(x: Column, good: float, bad: float) -> Column:
        return F.when(x > bad, -1).when(x <= good, 1).otherwise(0)

    rules = [
        vote(F.col("n_symbols") / chars, 0.01, 0.06),
        vote(1 - F.col("n_letters") / chars, 0.08, 0.12),
        vote(F.col("n_upper") / chars, 0.15, 0.30),
        vote(F.col("n_bangs") / words, 0.05, 0.20),
        vote(F.col("n_repeat_words") / words, 0.15, 0.30),
        vote(F.col("n_dup_lines") / lines, 0.15, 0.35),
        F.when((chars / words < 2.0) | (chars / words > 14.0), -1).when((chars / words >= 3.0) & (chars / words <= 10.0), 1).otherwise(0),
    ]
    return dict(zip(RULES, rules, strict=True))


def fit(counts: list[tuple[tuple[int, ...], int]], rounds: int = 50, prior: float = 0.8) -> tuple[list[dict[int, tuple[float, float]]], float]:
    """Expectation maximisation on vote patterns: for each rule and vote its log-likelihoods (bad, good), and the share of good.

    It starts from any vote against being a sign of a bad document. Votes are independent given the class. BELIEF counts
    as BELIEF_ROWS documents of either class, so that a vote never seen has a likelihood; on a corpus it weighs nothing.
    """
    rules = len(counts[0][0])
    good = [0.95 if min(v) > -1 else 0.1 for v, _ in counts]
    tables: list[dict[int, tuple[float, float]]] = []
    for _ in range(rounds):
        total = sum(n for _, n in counts)
        mass = sum(g * n for g, (_, n) in zip(good, counts, strict=True))
        prior = (mass + 1) / (total + 2)
        tables = []
        for r in range(rules):
            table = {}
            for vote in (-1, 0, 1):
                g = sum(p * n for p, (v, n) in zip(good, counts, strict=True) if v[r] == vote)
                b = sum((1 - p) * n for p, (v, n) in zip(good, counts, strict=True) if v[r] == vote)
                bad, fine = (BELIEF_ROWS * x for x in BELIEF[vote])
                table[vote] = (math.log((b + bad) / (total - mass + BELIEF_ROWS)), math.log((g + fine) / (mass + BELIEF_ROWS)))
            tables.append(table)
        good = []
        for v, _ in counts:
            z = math.log(prior / (1 - prior)) + sum(t[x][1] - t[x][0] for t, x in zip(tables, v, strict=True))
            good.append(1 / (1 + math.exp(-max(-60.0, min(60.0, z)))))
    return tables, prior


def voted(seen: DataFrame) -> DataFrame:
    return seen.select("*", base_failed().alias("base_failed"), *[v.cast("int").alias(f"vote_{k}") for k, v in votes().items()])


def learn(seen: DataFrame) -> Column:
    """The posterior probability of being good, as a column over the votes, estimated from all rows of voted()."""
    names = [f"vote_{k}" for k in RULES]
    # What the base rule rejects needs no verdict and would only teach the rules the base rule's own signs.
    counts = sorted((tuple(r[:-1]), r[-1]) for r in map(tuple, seen.where(~F.col("base_failed")).groupBy(*names).count().collect()))
    tables, prior = fit(counts) if counts else ([dict.fromkeys((-1, 0, 1), (0.0, 0.0))] * len(names), 0.5)
    z = F.lit(math.log(prior / (1 - prior)))
    for name, t in zip(names, tables, strict=True):
        c = F.col(name)
        z = z + F.when(c == 1, t[1][1] - t[1][0]).when(c == -1, t[-1][1] - t[-1][0]).otherwise(t[0][1] - t[0][0])
    return F.round(1 / (1 + F.exp(-z)), 9)


def _verdict(seen: DataFrame, p_good: Column, keep_at: float) -> DataFrame:
    return seen.withColumn("p_good", p_good).withColumn("kept", ~F.col("base_failed") & (F.col("p_good") >= keep_at))


def judge(docs: DataFrame, keep_at: float = 0.5) -> DataFrame:
    """features() with base_failed, p_good (posterior) and kept."""
    seen = staged(voted(features(docs)))
    return _verdict(seen, learn(seen), keep_at)


def keep_good(docs: DataFrame, keep_at: float = 0.5) -> DataFrame:
    """The rows of `docs` that judge() keeps. What the rules look at is read once: rows and votes are written side by side."""
    voters = ["base_failed", *[f"vote_{k}" for k in RULES]]
    seen = staged(voted(features(docs, whole=True)).select("row", *voters))
    return _verdict(seen, learn(seen), keep_at).where("kept").select("row.*")


def op3_quality_rules(spark, sf_dir: str) -> DataFrame:
    out = judge(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return out.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "p_good")


def _sql(rounds: int = 50) -> str:
    """The query in SQL: the rounds of fit() one after another over the counted vote patterns."""
    quoted, v = NO_LETTERS.replace("'", "''"), [f"vote_{k}" for k in RULES]
    share = lambda x, good, bad: f"CASE WHEN {x} > CAST({bad} AS DOUBLE) THEN -1 WHEN {x} <= CAST({good} AS DOUBLE) THEN 1 ELSE 0 END"
    rule = [
        share("n_symbols / chars", 0.01, 0.06), share("1 - n_letters / chars", 0.08, 0.12), share("n_upper / chars", 0.15, 0.30), share("n_bangs / words", 0.05, 0.20),
        share("n_repeat_words / words", 0.15, 0.30), share("n_dup_lines / lines", 0.15, 0.35),
        "CASE WHEN chars / words < 2 OR chars / words > 14 THEN -1 WHEN chars / words >= 3 AND chars / words <= 10 THEN 1 ELSE 0 END",
    ]
    name = {-1: "minus", 0: "none", 1: "plus"}
    sums = ", ".join(f"coalesce(sum(g * n) FILTER ({c} = {x}), 0) AS g_{c}_{name[x]}, coalesce(sum((1 - g) * n) FILTER ({c} = {x}), 0) AS b_{c}_{name[x]}" for c in v for x in BELIEF)

    def weigh(c: str, x: int) -> str:
        bad, fine = (BELIEF_ROWS * b for b in BELIEF[x])
        return f"ln((g_{c}_{name[x]} + {fine!r}) / (mass + {BELIEF_ROWS})) - ln((b_{c}_{name[x]} + {bad!r}) / (total - mass + {BELIEF_ROWS}))"

    prior = "ln((mass + 1) / (total - mass + 1))"
    z = " + ".join([prior, *[f"CASE {c} " + " ".join(f"WHEN {x} THEN {weigh(c, x)}" for x in BELIEF) + " END" for c in v]])
    steps = []
    for k in range(rounds):
        steps.append(f"m{k} AS MATERIALIZED (SELECT sum(n) AS total, sum(g * n) AS mass, {sums} FROM e{k})")
        steps.append(f"e{k + 1} AS MATERIALIZED (SELECT {', '.join(v)}, n, 1 / (1 + exp(-greatest(-60, least(60, {z})))) AS g FROM e{k}, m{k})")
    return (
        r"""
WITH doc AS (SELECT row_number() OVER (ORDER BY doc_id) AS r, doc_id, coalesce(text, '') AS t, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
win AS (SELECT r, k, md5(array_to_string(w[k : k + 2], ' ')) AS g FROM (SELECT r, w, unnest(range(1, len(w) - 1)) AS k FROM doc WHERE len(w) >= 3)),
twice AS (SELECT r, k FROM (SELECT r, k, count(*) OVER (PARTITION BY r, g) AS c FROM win) WHERE c > 1),
covered AS (SELECT r, count(*) AS n FROM (SELECT DISTINCT r, unnest(range(k, k + 3)) AS p FROM twice) GROUP BY r),
lined AS (SELECT r, [x for x in string_split(t, chr(10)) if regexp_matches(x, '[^\x20\x09-\x0D]')] AS l FROM doc),
seen AS (
  SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(length(array_to_string(w, '')) AS BIGINT) AS word_chars,
"""
        + f"""         CAST(length(t) - length(translate(t, '{SYMBOLS}', '')) AS BIGINT) AS n_symbols, length(t) - length(translate(t, '!', '')) AS n_bangs,
         length(regexp_replace(t, '[^A-Z]+', '', 'g')) AS n_upper, length(translate(t, '{quoted}', '')) AS n_letters,
         len(l) AS n_lines, CAST(len(l) - len(list_distinct(l)) AS BIGINT) AS n_dup_lines, coalesce(n, 0) AS n_repeat_words
  FROM doc JOIN lined USING (r) LEFT JOIN covered USING (r)),
cast_votes AS (
  SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed,
         {", ".join(f"{x} AS {c}" for x, c in zip(rule, v, strict=True))}
  FROM (SELECT *, greatest(n_words, 1) AS words, greatest(word_chars, 1) AS chars, greatest(n_lines, 1) AS lines FROM seen)),
e0 AS MATERIALIZED (SELECT {", ".join(v)}, count(*) AS n, CASE WHEN least({", ".join(v)}) > -1 THEN CAST(0.95 AS DOUBLE) ELSE 0.1 END AS g FROM cast_votes WHERE NOT base_failed GROUP BY ALL),
{", ".join(steps[:-1])},
scored AS (SELECT *, round(1 / (1 + exp(-({z}))), 9) AS p_good FROM cast_votes, m{rounds - 1})
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, NOT base_failed AND p_good >= 0.5 AS kept, p_good FROM scored
"""
    )


OP3_SQL = _sql()

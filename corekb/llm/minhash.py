"""Near-duplicate documents with HyperMinHash.

A document is the set of its distinct word shingles. Its sketch has `BUCKETS` registers of 16 bits: of the
least hash in a bucket the number of leading zeros and the ten bits after them. Registers are banded; sets
that agree in a band are candidates. Copies never meet: equal sets become one node first. Then

1. a star round: in each band bucket the members are compared with one centre (each takes the centre it shares
   most bands with), so a bucket of any size gives a link per member and not all pairs;
2. a joining round: in buckets that still hold several components each member is compared with the
   likeliest member of any other component, by the Jaccard estimate of their registers (corrected for chance agreement);
3. a closing round: what pairs across components are left in a bucket and the sketches do not rule out are verified, block by block.

Beside its registers a set keeps `BITS` parity bits (each shingle flips one). Two sets differ in at least as many
shingles as parity bits, so rounds 2 and 3 also rule out pairs with more differing bits than linked sets can have
differing shingles, which is tight where 128 registers are coarse: sets of some hundred shingles with a long passage in common.

Every link is confirmed on the full sets. With 32 bands of 4 registers a pair at the threshold misses all
bands with probability below 1e-7; the estimate's slack is nearly five standard deviations, that of the parity bits six.

Defined cases: null, empty and blank texts have no shingles and are components of their own; a text of
fewer words than a shingle is one shingle; a null doc_id comes after all others, and a component of nulls
alone has a null id; repeated rows are copies; an empty table gives no rows; further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from corekb.llm import scan
from corekb.llm.anchors import key_columns, keyed
from corekb.llm.common import staged
from corekb.operators.components import components
from corekb.scratch import release

BUCKETS, BANDS, MANTISSA = 128, 32, 10
WIDTH = BUCKETS // BANDS
#: Members of a block, and of a group that is verified against one text.
BLOCK, CHUNK = 4096, 64
#: Buckets of so many members at most are compared many at once.
FEW_MEMBERS = 64
#: Estimates this far under the threshold are ruled out; sets with fewer registers in use are always verified.
SLACK, FEW = 0.17, 40
STAR_ROUNDS = 1
#: Parity bits of a set, and standard deviations by which they may be off where they are too many to be a bound.
BITS, BITS_SLACK, FOLD = 2048, 6, 4


def shingles(data: np.ndarray, bounds: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """(row, hash) of the distinct shingles of a group of texts, in order."""
    data = scan.LOWER[data]
    starts, ends, rows = scan.word_bounds(data, bounds, scan.NOT_BLANK)
    hashes, count = scan.word_hashes(data, starts, ends), np.diff(rows)
    sums = scan.Sums(hashes)
    size = np.where(count >= width, count - width + 1, np.minimum(count, 1))
    row = np.repeat(np.arange(len(count)), size)
    first = rows[:-1][row] + np.arange(int(size.sum())) - np.repeat(np.cumsum(size) - size, size)
    names = sums.of(first, np.minimum(first + width, rows[1:][row]))
    order = np.lexsort((names, row))
    row, names = row[order], names[order]
    new = np.ones(len(row), dtype=bool)
    new[1:] = (row[1:] != row[:-1]) | (names[1:] != names[:-1])
    return row[new], names[new]


def registers(row: np.ndarray, names: np.ndarray, n: int) -> np.ndarray:
    """The sketches of n sets; (row, names) in order. 0 marks an empty bucket."""
    out = np.zeros((n, BUCKETS), dtype=np.uint16)
    bits = BUCKETS.bit_length() - 1
    bucket = (names >> np.uint64(64 - bits)).astype(np.int64)
    least = np.ones(len(row), dtype=bool)
    least[1:] = (row[1:] != row[:-1]) | (bucket[1:] != bucket[:-1])
    rest = (names[least] << np.uint64(bits)) | np.uint64(1 << (bits - 1))
    spread = rest.copy()
    for k in (1, 2, 4, 8, 16, 32):
        spread |= spread >> np.uint64(k)
    zeros = (64 - np.bitwise_count(spread)).astype(np.uint64)
    after = (rest << zeros) << np.uint64(1)
    out[row[least], bucket[least]] = ((zeros + np.uint64(1)) << np.uint64(MANTISSA)) | (after >> np.uint64(64 - MANTISSA))
    return out


def parities(row: np.ndarray, names: np.ndarray, n: int) -> np.ndarray:
    """Parity bits of n sets, packed; (row, names) in order."""
    out = np.zeros((n, BITS // 8), dtype=np.uint8)
    bit = (scan.mix(names * scan.BASES[0]) >> np.uint64(65 - BITS.bit_length())).astype(np.int64)
    for a in range(0, n, 4096):
        b = min(a + 4096, n)
        i, j = np.searchsorted(row, (a, b))
        flat = np.bincount((row[i:j] - a) * BITS + bit[i:j], minlength=(b - a) * BITS) & 1
        out[a:b] = np.packbits(flat.astype(bool).reshape(b - a, BITS), axis=1)
    return out


def most_bits(total: np.ndarray, percent: int, bits: int = BITS) -> np.ndarray:
    """Parity bits, of `bits`, in which linked sets of `total` shingles together may differ."""
    apart = (100 - percent) / (100 + percent) * total
    flat = np.exp(-2 * apart / bits)
    likely = bits / 2 * (1 - flat) + BITS_SLACK * np.sqrt(bits / 4 * (1 - flat * flat))
    return np.minimum(apart, likely) + 1e-9


def estimate(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Jaccard estimates of sketches, and the number of registers in use in either."""
    used = ((a > 0) | (b > 0)).sum(-1)
    same = ((a == b) & (a > 0)).sum(-1)
    chance = used * 0.17 * 2.0 ** (1 - MANTISSA)
    return np.maximum(same - chance, 0) / np.maximum(used - chance, 1e-9), used


def sketch(texts: DataFrame, width: int) -> DataFrame:
    """(doc_id, doc, tag, n, node, check, sketch, parity) of keyed texts: node and check name the set."""
    kind = texts.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, bounds = scan.texts(batch)
            for a, b in scan.groups(bounds):
                row, names = shingles(data[bounds[a] : bounds[b]], bounds[a : b + 1] - bounds[a], width)
                n = np.bincount(row, minlength=b - a)
                cuts = np.concatenate([[0], np.cumsum(n)])
                upto = [np.concatenate([np.zeros(1, dtype=np.uint64), np.cumsum(scan.mix(names * odd))]) for odd in scan.BASES]
                node, check = ((u[cuts[1:]] - u[cuts[:-1]]).view(np.int64) for u in upto)
                regs = registers(row, names, b - a)
                columns = [batch.column(k).slice(a, b - a) for k in (0, 2, 3)]
                columns += [pa.array(n.astype(np.int64)), pa.array(node), pa.array(check), pa.array([r.tobytes() for r in regs], pa.binary()), pa.array([x.tobytes() for x in parities(row, names, b - a)], pa.binary())]
                yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "doc", "tag", "n", "node", "check", "sketch", "parity"])

    return texts.mapInArrow(run, f"doc_id {kind}, doc long, tag long, n long, node long, check long, sketch binary, parity binary")


def _buckets(nodes: DataFrame) -> DataFrame:
    """(bucket, node): one row for each band in use."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            regs = np.frombuffer(b"".join(batch.column(1).to_pylist()), dtype=np.uint64).reshape(-1, BANDS)
            bands = scan.mix(regs * scan.BASES[0] + np.arange(BANDS, dtype=np.uint64) * scan.BASES[1]).view(np.int64)
            which, band = np.nonzero(regs)
            yield pa.RecordBatch.from_arrays([pa.array(bands[which, band]), batch.column(0).take(pa.array(which))], names=["bucket", "node"])

    return nodes.select("node", "sketch").mapInArrow(run, "bucket long, node long")


def _verify(width: int, percent: int):
    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by("side")
        kept = None
        a, nodes = table.column("a")[0].as_py(), table.column("node").to_pylist()
        found = []
        for k, text in enumerate(table.column("text").to_pylist()):
            data = np.frombuffer(text.encode(), dtype=np.uint8)
            _, names = shingles(data, np.array([0, len(data)]), width)
            if kept is None:
                kept = names
                continue
            common = len(np.intersect1d(kept, names, assume_unique=True))
            if 100 * common >= percent * (len(kept) + len(names) - common):
                found.append(nodes[k])
        return pa.table({"a": pa.array([a] * len(found), pa.int64()), "b": pa.array(found, pa.int64())})

    return run


def confirmed(pairs: DataFrame, texts: DataFrame, width: int, percent: int) -> DataFrame:
    """The pairs (a, b) whose full sets are linked. The text of a goes once to each CHUNK of its partners."""
    degree = pairs.groupBy("a").agg(F.ceil(F.count(F.lit(1)) / CHUNK).alias("chunks"))
    dealt = pairs.join(degree, "a").select("a", "b", F.pmod(F.xxhash64("b"), F.col("chunks")).alias("chunk"))
    left = dealt.select("a", "chunk").distinct().join(texts.withColumnRenamed("node", "a"), "a").select("a", "chunk", F.lit(0).alias("side"), F.col("a").alias("node"), "text")
    right = dealt.join(texts.withColumnRenamed("node", "b"), "b").select("a", "chunk", F.lit(1).alias("side"), F.col("b").alias("node"), "text")
    return left.unionByName(right).groupBy("a", "chunk").applyInArrow(_verify(width, percent), "a long, b long")


def _near(one: tuple, two: tuple, percent: int) -> tuple[np.ndarray, np.ndarray]:
    """Whether the sketches of sets (n, registers, parity bits) leave a link possible, and the Jaccard estimates.

    A register differs only if its bucket holds a shingle of one set alone, and a parity bit only if a shingle of one
    set alone has it; linked sets have at most (1 - t) / (1 + t) of both sizes together of those, so no link is lost there.
    The estimate rules out more where many registers are in use.
    """
    (n, regs, bits), (m, others, other_bits) = one, two
    near, used = estimate(regs, others)
    some = (regs != others).sum(-1) <= (100 - percent) / (100 + percent) * (n + m) + 1e-9
    some &= np.bitwise_count(bits ^ other_bits).sum(-1) <= most_bits(n + m, percent)
    return some & ((near >= percent / 100 - SLACK) | (used < FEW)), near


def _sketches(table, n: str = "n", sketch: str = "sketch", parity: str = "parity") -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    packed = [np.frombuffer(b"".join(table.column(name).to_pylist()), dtype=np.uint64).reshape(table.num_rows, -1) for name in (sketch, parity)]
    return table.column(n).to_numpy(), packed[0].view(np.uint16), packed[1]


def _likely(pairs: DataFrame, nodes: DataFrame, percent: int) -> DataFrame:
    """The pairs (a, b) that the sketches leave."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            some, _ = _near(_sketches(batch), _sketches(batch, "n2", "sketch2", "parity2"), percent)
            yield batch.select(["a", "b"]).filter(pa.array(some))

    own = nodes.select(F.col("node").alias("a"), "n", "sketch", "parity")
    other = nodes.select(F.col("node").alias("b"), F.col("n").alias("n2"), F.col("sketch").alias("sketch2"), F.col("parity").alias("parity2"))
    return pairs.join(own, "a").join(other, "b").select("a", "b", "n", "sketch", "parity", "n2", "sketch2", "parity2").mapInArrow(run, "a long, b long")


def _whole(batches: Iterator[pa.RecordBatch], keys: list[str]) -> Iterator[pa.Table]:
    """The rows of batches, in their order, as tables that hold all or none of the rows equal in `keys`; equal rows follow one another."""
    rest = None
    for batch in batches:
        table = pa.Table.from_batches([batch]) if rest is None else pa.concat_tables([rest, pa.Table.from_batches([batch])])
        cuts = _starts(table, keys)
        cut = int(cuts[-1]) if len(cuts) else 0
        if cut:
            yield table.slice(0, cut)
        rest = table.slice(cut)
    if rest is not None and rest.num_rows:
        yield rest


def _starts(table: pa.Table, keys: list[str]) -> np.ndarray:
    """Where rows with other keys than the row before begin."""
    new = np.zeros(table.num_rows, dtype=bool)
    new[:1] = True
    for key in keys:
        x = table.column(key).to_numpy()
        new[1:] |= x[1:] != x[:-1]
    return np.flatnonzero(new)


def _few_members(rows: np.ndarray, partners: np.ndarray, of: tuple, percent: int, best: bool) -> tuple[np.ndarray, np.ndarray]:
    """As _pair_of_blocks(), of many small buckets at once: each of `rows` with so many `partners` that follow it."""
    node, comp, n, regs, bits, folded = of
    found: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
    i = np.repeat(rows, partners)
    j = i + 1 + np.arange(len(i)) - np.repeat(np.cumsum(partners) - partners, partners)
    some = (100 * n[i] >= percent * n[j]) & (comp[i] != comp[j])
    i, j = i[some], j[some]
    some = np.bitwise_count(folded[i] ^ folded[j]).sum(-1) <= most_bits(n[i] + n[j], percent, BITS // FOLD)
    i, j = i[some], j[some]
    for k in range(0, len(i), BLOCK):
        x, y = i[k : k + BLOCK], j[k : k + BLOCK]
        some, near = _near((n[x], regs[x], bits[x]), (n[y], regs[y], bits[y]), percent)
        found.append((x[some], y[some], near[some]))
    x, y, near = (np.concatenate(c) for c in zip(*found, strict=True)) if found else (i, j, np.zeros(0))
    if best:
        x, y, near = np.concatenate([x, y]), np.concatenate([y, x]), np.concatenate([near, near])
        order = np.lexsort((node[y], -near, x))
        x, y = x[order], y[order]
        first = np.ones(len(x), dtype=bool)
        first[1:] = x[1:] != x[:-1]
        x, y = x[first], y[first]
    return node[x], node[y]


def _pair_of_blocks(block: np.ndarray, one: int, two: int, of: tuple, percent: int, best: bool) -> tuple[np.ndarray, np.ndarray]:
    """Pairs of members of different components that the sketches leave, from one pair of blocks of a bucket; with `best`
    only the likeliest partner of each member.

    Members stand by size, so those that can be linked with one are a slice; parity bits folded to a quarter are looked at
    first (folding gives the parity bits of a shorter sketch), against the bound of the largest in the slice.
    """
    node, comp, n, regs, bits, folded = of
    left, right = np.flatnonzero(block == one), np.flatnonzero(block == two)
    sizes, comps, across = n[right], comp[right], np.ascontiguousarray(folded[right].T)
    low, high = np.searchsorted(sizes, -(-percent * n[left] // 100)), np.searchsorted(sizes, 100 * n[left] // percent, side="right")
    if one == two and not best:
        low = np.maximum(low, np.arange(len(left)) + 1)
    most = most_bits(n[left] + sizes[np.clip(high - 1, 0, None)], percent, BITS // FOLD) if len(right) else low
    found: list[tuple[np.ndarray, np.ndarray]] = []
    for i, a, b, limit in zip(left, low, high, most, strict=True):
        if a >= b:
            continue
        differ = np.bitwise_count(across[:, a:b] ^ folded[i][:, None]).sum(0, dtype=np.uint16)
        other = right[a:b][(differ <= limit) & (comps[a:b] != comp[i])]
        if len(other):
            some, near = _near((n[i], regs[i], bits[i]), (n[other], regs[other], bits[other]), percent)
            other, near = other[some], near[some]
            if best and len(other):
                other = other[np.lexsort((node[other], -near))[:1]]
            found.append((np.full(len(other), node[i]), node[other]))
    return tuple(np.concatenate(x) for x in zip(*found, strict=True)) if found else (np.zeros(0, dtype=np.int64),) * 2


def _blocks(percent: int, best: bool):
    """The pairs of all pairs of blocks (bucket, one, two) of a partition, in order of these. Most buckets have two or three members."""
    keys = ["bucket", "one", "two"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table in _whole(batches, keys):
            table = table.sort_by([(key, "ascending") for key in [*keys, "n", "node"]])
            one, two, block, node, comp = (table.column(x).to_numpy() for x in ("one", "two", "block", "node", "component"))
            n, regs, bits = _sketches(table)
            of = (node, comp, n, regs, bits, np.bitwise_xor.reduce(bits.reshape(len(bits), FOLD, -1), axis=1))
            starts = _starts(table, keys)
            ends = np.append(starts[1:], table.num_rows)
            small = (ends - starts <= FEW_MEMBERS) & (one[starts] == two[starts])
            last = np.repeat(ends, ends - starts)
            rows = np.flatnonzero(np.repeat(small, ends - starts))
            found = [_few_members(rows, last[rows] - rows - 1, of, percent, best)]
            for a, b in zip(starts[~small], ends[~small], strict=True):
                found.append(_pair_of_blocks(block[a:b], one[a], two[a], tuple(x[a:b] for x in of), percent, best))
            a, b = (np.concatenate(x) for x in zip(*found, strict=True))
            yield pa.RecordBatch.from_arrays([pa.array(np.minimum(a, b)), pa.array(np.maximum(a, b))], names=["a", "b"])

    return run


def near_duplicates(docs: DataFrame, width: int = 4, percent: int = 80) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept)."""
    return _near_duplicates(keyed(docs), width, percent).select("doc_id", "n_shingles", "component_id", "kept")


def keep_one(docs: DataFrame, width: int = 5, percent: int = 80) -> DataFrame:
    """The rows of `docs` without all but one of each group of near duplicates; texts without words stay."""
    key = ["doc", "tag"]
    chosen = _near_duplicates(keyed(docs), width, percent).where("kept").groupBy(*key).agg(F.count(F.lit(1)).alias("rows"))
    rows = docs.select(F.struct(*[docs[c] for c in docs.columns]).alias("row"), "doc_id", "text")
    placed = rows.select("row", *[c.alias(k) for k, c in zip(key, key_columns(), strict=True)])
    met = placed.join(staged(chosen).hint("shuffle_hash"), key)
    # Only rows equal in doc_id and text have a key in common; all but one of those go too.
    once, again = met.where("rows = 1"), met.where("rows > 1").dropDuplicates(key)
    return once.unionByName(again).select("row.*")


def _near_duplicates(texts: DataFrame, width: int, percent: int) -> DataFrame:
    seen = staged(sketch(texts, width), free=True)
    some = seen.where("n > 0")
    # Equal sets become one node, known by its first row.
    sets = staged(some.groupBy("node", "check", "n").agg(F.min(F.struct("doc", "tag")).alias("first"), F.min("doc_id").alias("doc_id")))
    heads = sets.select("node", "doc_id", "first.doc", "first.tag")
    nodes = staged(some.join(heads.select("node", "doc", "tag"), ["node", "doc", "tag"]).dropDuplicates(["node", "doc", "tag"]).select("node", "n", "sketch", "parity"))
    buckets = _buckets(nodes)
    shared = buckets.groupBy("bucket").agg(F.count(F.lit(1)).alias("members")).where("members > 1").select("bucket")
    members = staged(buckets.join(shared, "bucket"), free=True)
    # The texts of all nodes that may be linked, moved once.
    place = heads.join(members.select("node").distinct(), "node").select("node", "doc", "tag")
    held = staged(texts.join(place.hint("shuffle_hash"), ["doc", "tag"]).select("node", "text"), free=True)

    links = held.select(F.col("node").alias("a"), F.col("node").alias("b"))
    labels = links.select(F.col("a").alias("node"), F.col("b").alias("component"))
    for turn in range(STAR_ROUNDS):
        # In each bucket one centre, of the component that is commonest there; from the second round on only where several components are left.
        split = members.join(labels.join(nodes.select("node", "n"), "node"), "node")
        by_comp = split.groupBy("bucket", "component").agg(F.count(F.lit(1)).alias("size"), F.min(F.struct(F.xxhash64("node", "bucket", F.lit(turn)), "node", "n")).alias("pick"))
        centres = by_comp.groupBy("bucket").agg(F.max(F.struct("size", "component", "pick")).alias("top"), F.count(F.lit(1)).alias("comps")).where("comps > 1")
        centres = centres.select("bucket", F.col("top.component").alias("of"), F.col("top.pick.node").alias("a"), F.col("top.pick.n").alias("an"))
        pairs = split.join(centres, "bucket").where("component != of and 100 * least(n, an) >= " + f"{percent} * greatest(n, an)").groupBy("node", "a").agg(F.count(F.lit(1)).alias("agree"))
        best = pairs.groupBy(F.col("node").alias("b")).agg(F.max_by("a", F.struct("agree", "a")).alias("a"))
        found = staged(confirmed(staged(_likely(best.select("a", "b"), nodes, percent), free=True), held, width, percent), free=True)
        links = links.unionByName(found)
        labels = components(links)

    for best in (True, False):
        split = members.join(labels, "node")
        kinds = split.groupBy("bucket").agg(F.count(F.lit(1)).alias("members"), F.min("component").alias("least"), F.max("component").alias("most"), F.bit_xor(F.xxhash64("node")).alias("who"))
        # Bands in which the same members meet are looked at once.
        left = kinds.where("least != most").groupBy("members", "who").agg(F.min("bucket").alias("bucket")).select("bucket", F.ceil(F.col("members") / BLOCK).cast("int").alias("blocks"))
        rows = split.join(left, "bucket").join(nodes.select("node", "n", "sketch", "parity"), "node").withColumn("block", F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int"))
        dealt = rows.withColumn("with", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))).select("bucket", F.least("block", "with").alias("one"), F.greatest("block", "with").alias("two"), "block", "node", "component", "n", "sketch", "parity")
        placed = dealt.repartition("bucket", "one", "two").sortWithinPartitions("bucket", "one", "two")
        rest = staged(placed.mapInArrow(_blocks(percent, best), "a long, b long").distinct(), free=True)
        if rest.isEmpty():
            break
        found = staged(confirmed(rest, held, width, percent), free=True)
        if not found.isEmpty():
            links = links.unionByName(found)
            labels = components(links)
    release(members, held, nodes)

    named = heads.join(labels, "node", "left").withColumn("component", F.coalesce("component", "node"))
    least = named.groupBy("component").agg(F.min("doc_id").alias("component_id"))
    answer = named.join(least, "component").select("node", "component_id")
    out = seen.join(answer, (seen.node == answer.node) & (seen.n > 0), "left").select("doc_id", "doc", "tag", F.col("n").alias("n_shingles"), F.when(F.col("n") > 0, F.col("component_id")).otherwise(F.col("doc_id")).alias("component_id"))
    return out.withColumn("kept", F.col("doc_id").eqNullSafe(F.col("component_id")))


def op6_minhash(spark, sf_dir: str) -> DataFrame:
    return near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet"))


OP6_SQL = r"""
WITH RECURSIVE doc AS (
  SELECT row_number() OVER (ORDER BY doc_id) AS r, doc_id,
         regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w
  FROM documents),
shingle AS (SELECT DISTINCT r, md5(array_to_string(w[k : k + 3], ' ')) AS g FROM (SELECT r, w, unnest(range(1, greatest(len(w) - 3, 1) + 1)) AS k FROM doc WHERE len(w) > 0)),
size AS (SELECT r, count(*) AS n FROM shingle GROUP BY r),
common AS (SELECT a.r AS a, b.r AS b, count(*) AS n FROM shingle a JOIN shingle b ON a.g = b.g AND a.r < b.r GROUP BY a.r, b.r),
link AS (SELECT c.a, c.b FROM common c JOIN size x ON x.r = c.a JOIN size y ON y.r = c.b WHERE 100 * c.n >= 80 * (x.n + y.n - c.n)),
step AS (SELECT a, b FROM link UNION ALL SELECT b, a FROM link),
reach(a, b) AS (SELECT r, r FROM doc UNION SELECT reach.a, step.b FROM reach JOIN step ON reach.b = step.a),
least AS (SELECT reach.a AS r, min(doc.doc_id) AS component_id FROM reach JOIN doc ON doc.r = reach.b GROUP BY reach.a)
SELECT doc_id, coalesce(n, 0) AS n_shingles, component_id, doc_id = component_id AS kept
FROM doc JOIN least USING (r) LEFT JOIN size USING (r)
"""

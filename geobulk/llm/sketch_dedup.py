"""Near-duplicate detection on SetSketch registers.

A document's set is its distinct shingles of five words. Each of ``REGISTERS`` registers keeps the least of exponentially
distributed values of the set, rounded down to a power of ``BASE`` and truncated: registers of a union are the maxima of the
registers, and two sets agree in a register about as often as their similarity. ``BANDS`` bands of registers make candidate
buckets; the similarity of a candidate pair is estimated by maximum likelihood from how many registers are larger, smaller
and equal and from the known set sizes; pairs that may reach the threshold are confirmed on the full sets.

Documents with the same words are one class from the start, so exact copies cost one row. First every member of a bucket meets
a few centres, those of its buckets' centres that it shares most buckets with: a few estimates a member, which unite most groups. What is left are buckets whose members are still in different components: documents that share a passage, or copies of
one original that are alike to each other and not to the centre. Their members are compared without any limit. Two sets that reach the threshold share one of the first quarter of their shingles in
whatever order all sets are sorted, so members that share such a shingle, and may reach the threshold by their sizes and places,
are confirmed on their full sets. Rare shingles come first, so a passage that many share brings few of them together.

At similarity 0.75 a pair shares no band with probability 1.3e-6; the estimate's cut is four standard deviations lower.

Defined results: null, empty and wordless texts have an empty set and are linked with nothing; fewer than five words are one
shingle; rows repeated with the same words are one class, and of those with the same least id all are kept; null ids come
last, and of a group without any id one row is kept; rows with one id and different texts are told apart by their place; an
empty table gives an empty table; extra columns are ignored by ``report`` and carried by ``deduplicate``.
"""

from __future__ import annotations

from collections.abc import Iterator
from hashlib import md5

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, LongType

from .common import discard, fresh, materialise, scratch_bytes, slices, together, with_locator
from .components import components

WIDTH = 5
BANDS, ROWS = 50, 5
REGISTERS = BANDS * ROWS
#: Rounds in which members meet centres, and how many each meets; they only save work, the pairs that they leave are compared exactly.
STAR_ROUNDS, CENTRES = 4, 4
#: Slots of the table of shingle counts, documents that it is counted on, and the count that noise hardly reaches.
#: The table sets the order of shingles, which costs or saves candidates and never loses a pair.
SLOT_BITS, COUNTED, NOISE = 20, 20_000, 8
BASE = 1.001
SHIFT = 4000
PERCENT = 75
#: Pairs with an estimate below this are not confirmed: 0.75 less about four standard deviations of 250 registers.
CUT = 0.64
#: Keys of 8 bytes that may be broadcast, 16 MB. Beyond it the rows are joined by a shuffle.
BROADCAST_KEYS = 2_000_000
KEY_BYTES = 8

_rng = np.random.default_rng(20240229)
_FACTORS = (_rng.integers(0, 2**31, REGISTERS, dtype=np.int64) * 2 + 1).astype(np.uint32)
_PLACES = _rng.integers(0, 2**62, WIDTH, dtype=np.int64).astype(np.uint64) * np.uint64(2) + np.uint64(1)
_BAND_PLACES = _rng.integers(0, 2**62, ROWS, dtype=np.int64).astype(np.uint64) * np.uint64(2) + np.uint64(1)


def _mixed(x: np.ndarray) -> np.ndarray:
    """Spread the bits of 64-bit values."""
    x = (x ^ (x >> np.uint64(33))) * np.uint64(0xFF51AFD7ED558CCD)
    x = (x ^ (x >> np.uint64(33))) * np.uint64(0xC4CEB9FE1A85EC53)
    return x ^ (x >> np.uint64(33))


class Shingler:
    """Sets of shingle digests, with the digests of words kept."""

    KEEP = 120_000

    def __init__(self):
        self.kept: dict[bytes, bytes] = {}

    def words(self, text: str | None) -> list[bytes]:
        return text.encode("utf-8", "replace").lower().split() if text else []

    def shingles(self, words: list[bytes]) -> np.ndarray:
        """Sorted distinct 64-bit digests of the shingles."""
        if not words:
            return np.empty(0, dtype=np.uint64)
        if len(words) < WIDTH:
            return np.array([xxhash.xxh3_64_intdigest(b" ".join(words), seed=len(words))], dtype=np.uint64)
        kept = self.kept
        if len(kept) > self.KEEP:
            kept.clear()
        get, made = kept.get, []
        for w in words:
            d = get(w)
            if d is None:
                d = kept[w] = xxhash.xxh3_64_digest(w)
            made.append(d)
        h = np.frombuffer(b"".join(made), dtype="<u8")
        n = len(h) - WIDTH + 1
        total = h[:n] * _PLACES[0]
        for k in range(1, WIDTH):
            total = _mixed(total) + h[k : k + n] * _PLACES[k]
        return np.unique(_mixed(total))


def registers(shingles: np.ndarray) -> np.ndarray:
    """SetSketch registers of a set, 16 bits each; of a union: the elementwise maximum."""
    x = (shingles >> np.uint64(32)).astype(np.uint32)
    least = np.full(REGISTERS, 2**32 - 1, dtype=np.uint32)
    for i in range(0, len(x), 256):
        np.minimum(least, np.multiply.outer(x[i : i + 256], _FACTORS).min(axis=0), out=least)
    value = -np.log1p(-(least.astype(np.float64) + 0.5) / 2.0**32)
    return np.clip(np.floor(1 - np.log(value) / np.log(BASE)) + SHIFT, 0, 65535).astype(np.uint16)


def joint_estimate(a: np.ndarray, b: np.ndarray, na: np.ndarray, nb: np.ndarray) -> np.ndarray:
    """Maximum-likelihood similarity of pairs from registers (rows of a and b) and set sizes."""
    more, less = (a > b).sum(axis=1).astype(float), (a < b).sum(axis=1).astype(float)
    same = a.shape[1] - more - less
    u, v = na / (na + nb), nb / (na + nb)
    prob = lambda x: -np.log1p(-np.clip(x, 0, 1) * (BASE - 1) / BASE) / np.log(BASE)

    def likelihood(j):
        p, q = prob(u - v * j), prob(v - u * j)
        return more * np.log(np.maximum(p, 1e-12)) + less * np.log(np.maximum(q, 1e-12)) + same * np.log(np.maximum(1 - p - q, 1e-12))

    lo, hi = np.zeros(len(u)), np.minimum(u / v, v / u)
    for _ in range(40):  # the likelihood has one maximum
        x, y = lo + (hi - lo) / 3, hi - (hi - lo) / 3
        left = likelihood(x) < likelihood(y)
        lo, hi = np.where(left, x, lo), np.where(left, hi, y)
    return (lo + hi) / 2


def sketches(docs: DataFrame) -> DataFrame:
    """docs(doc_id, rid, text) -> doc_id, rid, n, digest of the words (null for an empty set), registers and, of sets of one shingle, its digest (single)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, made = Shingler(), {}
        for part in slices(batches):
            sizes, digests, regs, singles = [], [], [], []
            for text in part.column("text").to_pylist():
                ws = own.words(text)
                digest = md5(b" ".join(ws)).digest() if ws else None
                got = made.get(digest)
                if ws and got is None:
                    s = own.shingles(ws)
                    if len(made) > 5_000:
                        made.clear()
                    got = made[digest] = len(s), registers(s).tobytes(), int(s.view(np.int64)[0]) if len(s) == 1 else None
                n, r, one = got or (0, None, None)
                sizes.append(n)
                digests.append(digest)
                regs.append(r)
                singles.append(one)
            yield pa.RecordBatch.from_arrays(
                [part.column("doc_id"), part.column("rid"), pa.array(sizes, pa.int64()), pa.array(digests, pa.binary()), pa.array(regs, pa.binary()), pa.array(singles, pa.int64())], ["doc_id", "rid", "n", "digest", "regs", "single"]
            )

    return docs.mapInArrow(run, "doc_id long, rid long, n long, digest binary, regs binary, single long")


@F.pandas_udf(ArrayType(LongType()))
def band_keys(regs: pd.Series) -> pd.Series:
    """The keys of all bands of every class."""
    r = np.frombuffer(b"".join(regs), dtype=np.uint16).reshape(len(regs), BANDS, ROWS).astype(np.uint64)
    total = np.broadcast_to(np.arange(1, BANDS + 1, dtype=np.uint64), (len(regs), BANDS))
    for k in range(ROWS):
        total = _mixed(total) + (r[:, :, k] + np.uint64(1)) * _BAND_PLACES[k]
    return pd.Series(list(_mixed(total).view(np.int64)))


def few(keys: DataFrame, part_of: DataFrame | None = None) -> DataFrame:
    """Scratch rows of some bytes each (or some of a scratch table's), broadcast where their number allows it.

    They are distinct digests of 64 bits, which no file holds in fewer bytes: a small file is proof enough and takes no job.
    """
    table = keys if part_of is None else part_of
    small = hasattr(table, "scratch") and scratch_bytes(table) <= KEY_BYTES * BROADCAST_KEYS
    return F.broadcast(keys) if small or keys.count() <= BROADCAST_KEYS else keys


def stars(members: DataFrame, turn: int = 0) -> DataFrame:
    """members(key, node, label, degree) -> (x, y): every node with a few centres of other labels, if its buckets have any.

    A bucket's centre is the node with the most links so far, of equals the least one, and from the third turn on the first in an
    order that changes with the turn; so the buckets of a group tend to agree on it. Of the centres of its buckets a node meets those that it shares most of them with.
    """
    rank = F.shiftleft(F.least(F.col("degree"), F.lit(1 << 20)), 40) - F.shiftrightunsigned("node", 24) if turn < 2 else F.xxhash64("node", F.lit(turn))
    centres = members.groupBy("key").agg(F.max_by("node", rank).alias("centre"), F.max_by("label", rank).alias("centre_label"), F.min("label").alias("lo"), F.max("label").alias("hi")).where("lo <> hi")
    met = members.join(centres.select("key", "centre", "centre_label"), "key").where("label <> centre_label")
    shared = met.groupBy("node", "centre").agg(F.count(F.lit(1)).alias("k"))
    # A node has at most as many centres as bands.
    best = shared.groupBy("node").agg(F.sort_array(F.collect_list(F.struct((-F.col("k")).alias("k"), "centre"))).alias("b"))
    each = best.select("node", F.explode(F.slice("b", 1, CENTRES)).alias("b"))
    return each.select(F.least("node", "b.centre").alias("x"), F.greatest("node", "b.centre").alias("y")).distinct()


def estimated(pairs: DataFrame, active: DataFrame) -> DataFrame:
    """The pairs(x, y) of nodes that may reach the threshold."""

    @F.pandas_udf("double")
    def estimate(ra: pd.Series, rb: pd.Series, na: pd.Series, nb: pd.Series) -> pd.Series:
        rows = lambda r: np.frombuffer(b"".join(r), dtype=np.uint16).reshape(len(r), REGISTERS)
        return pd.Series(joint_estimate(rows(ra), rows(rb), na.to_numpy(float), nb.to_numpy(float)))

    side = lambda s, x: active.select(F.col("node").alias(x), F.col("n").alias(f"n{s}"), F.col("regs").alias(f"r{s}"))
    both = pairs.join(side("a", "x"), "x").join(side("b", "y"), "y")
    near = both.where(100 * F.least("na", "nb") >= PERCENT * F.greatest("na", "nb"))
    return near.select("x", "y", estimate("ra", "rb", "na", "nb").alias("est")).where(F.col("est") >= CUT).select("x", "y")


def texts_of(nodes: DataFrame, docs: DataFrame) -> DataFrame:
    """nodes(node, digest, rid), docs(rid, text) -> (node, digest, text), a row for each class."""
    both = docs.select("rid", "text").join(few(nodes), "rid").select("node", "digest", "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = Shingler()
        for part in slices(batches):
            fits = [md5(b" ".join(own.words(t))).digest() == d for d, t in zip(part.column("digest").to_pylist(), part.column("text").to_pylist(), strict=True)]
            yield part.filter(pa.array(fits, pa.bool_()))  # else another row whose place has the same digest

    return both.mapInArrow(run, "node long, digest binary, text string")


def confirmed(pairs: DataFrame, texts: DataFrame) -> DataFrame:
    """The digests (a, b) of those pairs(x, y) of nodes whose full sets reach the threshold."""
    wanted = materialise(pairs.select(F.explode(F.array("x", "y")).alias("node")).distinct(), "ids")
    some = texts.join(few(wanted), "node", "left_semi")
    side = lambda s, x: some.select(F.col("node").alias(x), F.col("digest").alias(s), F.col("text").alias(f"t{s}"))
    both = pairs.join(side("a", "x"), "x").join(side("b", "y"), "y").select("a", "b", "ta", "tb")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = Shingler()
        made: dict[bytes, np.ndarray] = {}

        def set_of(digest: bytes, text: str) -> np.ndarray:
            got = made.get(digest)
            if got is None:
                if len(made) > 200:
                    made.clear()
                got = made[digest] = own.shingles(own.words(text))
            return got

        for part in slices(batches):
            keep_a, keep_b = [], []
            for a, b, ta, tb in zip(*[part.column(c).to_pylist() for c in ("a", "b", "ta", "tb")], strict=True):
                x, y = set_of(a, ta), set_of(b, tb)
                common = len(np.intersect1d(x, y, assume_unique=True))
                if 100 * common >= PERCENT * (len(x) + len(y) - common):
                    keep_a.append(a)
                    keep_b.append(b)
            yield pa.RecordBatch.from_arrays([pa.array(keep_a, pa.binary()), pa.array(keep_b, pa.binary())], ["a", "b"])

    return both.mapInArrow(run, "a binary, b binary")


def shingled(nodes: DataFrame, texts: DataFrame, make, schema: str, part_of: DataFrame | None = None) -> DataFrame:
    """``make(node, label, shingles)`` -> rows, for every node(node, label) and the full set of its text."""
    both = texts.join(few(nodes, part_of), "node").select("node", "label", "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = Shingler()
        for part in slices(batches):
            yield from make([(node, label, own.shingles(own.words(text))) for node, label, text in zip(*[part.column(c).to_pylist() for c in ("node", "label", "text")], strict=True)])

    return both.mapInArrow(run, schema)


def shingle_counts(nodes: DataFrame, texts: DataFrame) -> np.ndarray:
    """How often the shingles of a slot occur in a bounded sample of the nodes; what noise can reach counts as nothing."""
    part = min(1.0, COUNTED / max(1, nodes.count()))
    some = nodes.where(F.pmod(F.xxhash64("node"), F.lit(1 << 20)) < int(part * (1 << 20)))

    def count(found):
        if found:
            slot, n = np.unique(np.concatenate([s for *_, s in found]) >> np.uint64(64 - SLOT_BITS), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(slot.astype(np.int32)), pa.array(n.astype(np.int64))], ["slot", "c"])

    sums = shingled(some, texts, count, "slot int, c long", nodes).groupBy("slot").agg(F.sum("c").alias("c")).where(F.col("c") > NOISE)
    got = sums.select("slot", F.least("c", F.lit(2**31 - 1)).cast("int").alias("c")).toArrow()  # at most 8 bytes a slot
    counts = np.zeros(1 << SLOT_BITS, dtype=np.int32)
    counts[got.column("slot").to_numpy()] = got.column("c").to_numpy()
    return counts


def prefix(shingles: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """The first shingles, rarest first: two sets that reach the threshold have one of them in common."""
    n = len(shingles)
    order = np.lexsort((shingles, counts[shingles >> np.uint64(64 - SLOT_BITS)]))
    return shingles[order[: n - (PERCENT * n + 99) // 100 + 1]]


def crossing(nodes: DataFrame, texts: DataFrame) -> DataFrame:
    """nodes(node, label) -> all pairs (x, y) of nodes with different labels that may reach the threshold."""
    counts = shingle_counts(nodes, texts)

    def cut(found):
        firsts = [prefix(s, counts) for *_, s in found]
        sizes = [len(p) for p in firsts]
        column = lambda values: np.repeat(np.array(values, dtype=np.int64), sizes)
        if found:
            tokens = np.concatenate(firsts).view(np.int64)
            at = np.concatenate([np.arange(k) for k in sizes])
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in (tokens, column([f[0] for f in found]), column([f[1] for f in found]), at.astype(np.int32), column([len(f[2]) for f in found]).astype(np.int32))], ["token", "node", "label", "at", "n"])

    tokens = materialise(shingled(nodes, texts, cut, "token long, node long, label long, at int, n int"), "prefixes")
    # Of a pair, the smaller set (of equals the lesser node) has the first common shingle even earlier, in its first seventh: a share
    # of 2 * 75 / 175 of it is common. Its own rare shingles fill most of that, so that few pairs come of a passage many share.
    early = lambda n, at: (100 + PERCENT) * (n - at) >= 2 * PERCENT * n
    mixed = tokens.groupBy("token").agg(F.min("label").alias("lo"), F.max("label").alias("hi"), F.max(early(F.col("n"), F.col("at"))).alias("early")).where("early AND lo <> hi")
    mixed = materialise(mixed.select("token"), "mixed")
    tokens = materialise(tokens.join(few(mixed), "token", "left_semi").distinct(), "shared")
    other = tokens.select("token", *[F.col(c).alias(f"{c}2") for c in ("node", "label", "at", "n")])
    # Both are sorted alike: after the first shingle in common no more are left than in the shorter rest.
    most = F.least(F.col("n") - F.col("at"), F.col("n2") - F.col("at2"))
    first = (F.col("n") < F.col("n2")) | ((F.col("n") == F.col("n2")) & (F.col("node") < F.col("node2")))
    met = tokens.where(early(F.col("n"), F.col("at"))).join(other, "token").where(first & (F.col("label") != F.col("label2")) & ((100 + PERCENT) * most >= PERCENT * (F.col("n") + F.col("n2"))))
    return met.select(F.least("node", "node2").alias("x"), F.greatest("node", "node2").alias("y")).distinct()


def resolve(docs: DataFrame) -> tuple[DataFrame, DataFrame, str]:
    """(``docs`` with the digest of each row's place, doc_id, rid, n, component_id and kept of every row, the name of that column)."""
    placed, file, row = with_locator(docs)
    (name,) = fresh(docs.columns, "__rid")
    placed = placed.withColumn(name, F.xxhash64(file, row)).drop(file, row)
    docs = placed.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(name).alias("rid"), "text")
    rows = materialise(sketches(docs), "sketches")
    grouped = rows.where("n > 0").groupBy("digest", "n", "regs", "single").agg(F.min("doc_id").alias("first_id"), F.min("rid").alias("rid"))
    classes = materialise(grouped.withColumn("node", F.xxhash64("digest")), "classes")
    # Sets of one shingle have no near copies but equal ones, which other words can have too (a word said six or seven times).
    single = classes.where("n = 1").select("single", "digest")
    least = single.groupBy("single").agg(F.min("digest").alias("a"))
    found = [materialise(single.join(least, "single").where("a <> digest").select("a", F.col("digest").alias("b")), "singles")]  # tables of links
    bands = classes.where("n > 1").select("node", F.explode(band_keys("regs")).alias("key"))
    often = materialise(bands.groupBy("key").agg(F.count(F.lit(1)).alias("k")).where("k > 1").select("key"), "often")
    members = materialise(bands.join(few(often), "key", "left_semi").select("key", "node"), "members")
    nodes = materialise(members.select("node").distinct(), "nodes")
    active = materialise(classes.join(few(nodes), "node", "left_semi").select("node", "digest", "n", "regs", "rid"), "active")
    texts = materialise(texts_of(active.select("node", "digest", "rid"), docs), "texts")
    none = F.lit(0).cast("long")
    labelled = members.withColumns({"label": F.col("node"), "degree": none})
    tried = []
    for k in range(STAR_ROUNDS + 1):
        pairs = stars(labelled, k)
        if tried:
            pairs = pairs.join(together(*tried), ["x", "y"], "left_anti")
        fresh_pairs = materialise(estimated(pairs, active), "untried")
        more = materialise(confirmed(fresh_pairs, texts), "more")
        if k > 1 and more.isEmpty():
            break
        tried.append(fresh_pairs)
        found.append(more)
        links = together(*found)
        roots = components(links)
        degrees = links.select(F.explode(F.array("a", "b")).alias("e")).groupBy("e").agg(F.count(F.lit(1)).alias("degree"))
        known = materialise(roots.join(degrees, roots["node"] == degrees["e"]).select(F.xxhash64("node").alias("node"), F.xxhash64("root").alias("label"), "degree"), "known")
        marked = members.join(known, "node", "left").select("key", "node", F.coalesce("label", "node").alias("label"), F.coalesce("degree", none).alias("degree"))
        # The members of buckets that still hold different components.
        mixed = marked.groupBy("key").agg(F.min("label").alias("lo"), F.max("label").alias("hi"), F.count(F.lit(1)).alias("k")).where("lo <> hi").select("key", "k")
        labelled = materialise(marked.join(mixed, "key"), "crowded")
    # What is still apart is compared without a limit: the two members of a bucket with each other, those of larger ones by their shingles.
    two = labelled.where("k = 2").groupBy("key").agg(F.min("node").alias("x"), F.max("node").alias("y")).select("x", "y").distinct()
    apart = materialise(labelled.where("k > 2").select("node", "label").distinct(), "apart")
    before = together(*tried)
    rest = crossing(apart, texts).join(before, ["x", "y"], "left_anti").unionByName(estimated(two.join(before, ["x", "y"], "left_anti"), active))
    fresh_pairs = materialise(rest.distinct(), "crossing")
    found.append(materialise(confirmed(fresh_pairs, texts), "rest"))
    roots = components(together(*found))
    of_class = classes.join(roots, classes["digest"] == roots["node"], "left").select("digest", "first_id", "rid", F.coalesce("root", "digest").alias("root"))
    of_root = of_class.groupBy("root").agg(F.min("first_id").alias("component_id"), F.min("rid").alias("least"))
    named = materialise(of_class.join(of_root, "root").select("digest", "component_id", "least"), "named")
    both = rows.select("doc_id", "rid", "n", "digest").join(named, "digest", "left")
    kept = F.when(F.col("n") == 0, True).when(F.col("component_id").isNull(), F.col("rid") == F.col("least")).otherwise(F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(False)))
    discard(often, members, nodes, active, texts)
    return placed, both.select("doc_id", "rid", "n", F.when(F.col("n") > 0, F.col("component_id")).otherwise(F.col("doc_id")).alias("component_id"), kept.alias("kept")), name


def report(docs: DataFrame) -> DataFrame:
    return resolve(docs.select("doc_id", "text"))[1].select("doc_id", F.col("n").alias("n_shingles"), "component_id", "kept")


def deduplicate(docs: DataFrame) -> DataFrame:
    """One document of each group stays; the columns of ``docs``."""
    placed, found, name = resolve(docs)
    gone = few(materialise(found.where("NOT kept").select(F.col("rid").alias(name)), "gone"))
    return placed.join(gone, name, "left_anti").drop(name)


#: All pairs that share a shingle, and what links reach: an answer for tables of some thousand rows.
ORACLE = """
WITH RECURSIVE t AS (SELECT row_number() OVER () AS rid, doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
s AS (SELECT rid, doc_id, CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 5 THEN [array_to_string(w, ' ')] ELSE list_distinct(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i+4], ' '))) END AS sh FROM t),
g AS (SELECT rid, len(sh) AS n, unnest(sh) AS shingle FROM s),
p AS (SELECT a.rid AS x, b.rid AS y, any_value(a.n) AS na, any_value(b.n) AS nb, count(*) AS c FROM g a JOIN g b ON a.shingle = b.shingle AND a.rid < b.rid GROUP BY a.rid, b.rid),
l AS (SELECT x, y FROM p WHERE 100 * c >= 75 * (na + nb - c)), b AS (SELECT x, y FROM l UNION ALL SELECT y, x FROM l),
r AS (SELECT rid AS node, rid AS reach FROM s UNION SELECT r.node, b.y FROM r JOIN b ON r.reach = b.x),
m AS (SELECT r.node, min(s.doc_id) AS component_id FROM r JOIN s ON r.reach = s.rid GROUP BY r.node)
SELECT s.doc_id, CAST(len(sh) AS BIGINT) AS n_shingles, component_id, s.doc_id = component_id AS kept FROM s JOIN m ON s.rid = m.node
"""

"""Toxicity by class-conditional Kneser-Ney models.

Two interpolated Kneser-Ney models, of toxic and of ordinary texts, share their shape: word pairs back off to words by
continuation counts, and words to the characters of the word (again Kneser-Ney, orders 1 to 5, the lower three from counts
that both classes share), so that a word never seen is judged by its stem. A text's evidence is the length-normalised difference of the two log-likelihoods, over the whole text and
over its spans of ``SPAN`` words, where the strongest span decides: a few words of abuse in a long text are not averaged away.
A logistic map, fitted on labelled texts that gave no counts, turns the evidence into a score.

The models are fitted on a bounded sample of labelled rows (``MAX_PER_CLASS`` a class, chosen by a digest of the id) and on all
words of each, so what every task gets is bounded by the words of so many rows. Scoring is one pass over all texts without a shuffle.

Defined results: null and empty texts have no evidence and get the score of evidence zero; rows without a label are scored
and never learnt from; an id labelled more than once is toxic if one label says so; without labelled rows of both classes
every score is 0; an empty table gives an empty table; extra columns are carried (new names: score, predicted, log_toxic and log_ordinary, or score_2 and so on).
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import CHUNKS, Packed, chunks, columns_of, fresh, materialise, slices, table

#: Labelled rows of a class that the models may learn from.
MAX_PER_CLASS = 6000
#: Pairs that a task holds before it hands their counts on; Spark sums them.
PAIRS_AT_ONCE = 200_000
SPAN = 12
ORDER = 5
#: Orders of the character model that the classes share.
SHARED = 3
DISCOUNT = 0.75
THRESHOLD = 0.3
#: Names of what ``score`` adds.
ADDED = ("score", "predicted", "log_toxic", "log_ordinary")


def tokens_of(text: str | None) -> list[bytes]:
    return text.encode("utf-8", "replace").lower().split() if text else []


def bare(word: bytes) -> str:
    """A word without the marks around it."""
    return word.decode("utf-8", "replace").strip(".,;:!?*#$%&|<>()[]{}\"'«»“”‘’…-_=+/\\~^") or "."


class CharModel:
    """Interpolated Kneser-Ney over the characters of a word, one table of counts an order."""

    def __init__(self, words: Iterator[tuple[str, int]], alphabet: int, shared: CharModel | None = None):
        self.alphabet, self.shared = alphabet, shared
        self.tables: list[dict[str, int]] = [{} for _ in range(ORDER)]
        # Each distinct word counts by the logarithm of its frequency: types matter more than tokens in a stem model.
        top = self.tables[ORDER - 1]
        for w, n in words:
            weight = 1 + int(math.log2(n))
            for gram in grams(w):
                top[gram] = top.get(gram, 0) + weight
        for k in range(ORDER - 2, -1, -1):  # continuation counts: in how many longer contexts a gram was seen
            lower = self.tables[k]
            for key in self.tables[k + 1]:
                lower[key[1:]] = lower.get(key[1:], 0) + 1
        self.context: list[dict[str, tuple[int, int]]] = []
        for t in self.tables:
            c: dict[str, tuple[int, int]] = {}
            for key, n in t.items():
                total, kinds = c.get(key[:-1], (0, 0))
                c[key[:-1]] = (total + n, kinds + 1)
            self.context.append(c)
        self.kept: dict[str, float] = {}

    def gram(self, gram: str) -> float:
        """log P(last character | the ones before)."""
        p, low = 1.0 / self.alphabet, 0
        if self.shared is not None:  # below the two longest orders both classes share one model
            p, low = self.shared.low(gram[ORDER - SHARED :]), SHARED
        for k in range(low, ORDER):
            part = gram[ORDER - 1 - k :]
            seen = self.context[k].get(part[:-1])
            if seen is None:
                break
            total, kinds = seen
            p = max(self.tables[k].get(part, 0) - DISCOUNT, 0.0) / total + DISCOUNT * kinds / total * p
        return math.log(p)

    def low(self, end: str) -> float:
        """P(last character | the SHARED - 1 before)."""
        got = self.kept.get(end)
        if got is None:
            p = 1.0 / self.alphabet
            for k in range(SHARED):
                part = end[SHARED - 1 - k :]
                seen = self.context[k].get(part[:-1])
                if seen is None:
                    break
                total, kinds = seen
                p = max(self.tables[k].get(part, 0) - DISCOUNT, 0.0) / total + DISCOUNT * kinds / total * p
            got = self.kept[end] = p
        return got

    def log(self, word: str) -> float:
        kept = self.kept  # while the model is made
        return sum([kept[g] if g in kept else kept.setdefault(g, self.gram(g)) for g in grams(word)])


def grams(word: str) -> list[str]:
    padded = "^" * (ORDER - 1) + word + "$"
    return [padded[i : i + ORDER] for i in range(len(word) + 1)]


class Scorer:
    """log P of the words of a text, each after the one before, under a toxic and an ordinary model; keeps words that it has judged.

    words: (word, toxic count, toxic predecessors, ordinary count, ordinary predecessors);
    pairs: (a, b, toxic count, ordinary count, toxic and ordinary count of a, distinct successors and count of a in both).
    A pair that was counted has its discounted count plus the back-off share of its second word; any other pair is the second word
    alone. The weight with which a pair backs off is shared by the classes, so that a rare pair is no evidence by itself.
    """

    KEEP, GRAMS, CLIP = 120_000, 250_000, 8.0

    def __init__(self, words: pd.DataFrame, pairs: pd.DataFrame):
        log = lambda x: math.log(max(x, 1e-280))
        alphabet = len(set().union(*map(set, words["w"]))) + 2
        shared = CharModel(zip(words["w"], words["nt"] + words["no"], strict=True), alphabet)
        model = lambda n: CharModel(((w, c) for w, c in zip(words["w"], words[n], strict=True) if c), alphabet, shared)
        self.toxic, self.ordinary = model("nt"), model("no")
        kinds = [max(1, int(words[k].sum())) for k in ("kt", "ko")]
        back = [DISCOUNT * int((words[k] > 0).sum()) / n for k, n in zip(("kt", "ko"), kinds, strict=True)]
        self.back = log(back[0]), log(back[1])
        self.known: dict[str, tuple[float, float]] = {}
        partners = set(pairs["b"])
        likely: dict[str, tuple[float, float]] = {}
        often = words[(words["nt"] + words["no"] > 1) | words["w"].isin(partners)]
        for w, kt, ko in zip(often["w"], often["kt"], often["ko"], strict=True):
            low = [math.exp(max(-600.0, m.log(w))) for m in (self.toxic, self.ordinary)]
            p = tuple(max(k - DISCOUNT, 0.0) / n + b * x for k, n, b, x in zip((kt, ko), kinds, back, low, strict=True))
            self.known[w] = log(p[0]), log(p[1])
            if w in partners:
                likely[w] = p
        digests = {w: xxhash.xxh3_64_intdigest(w) for w in {*pairs["a"], *partners}}
        rows = []
        for a, b, ct, co, nt, no, k, n in pairs[["a", "b", "ct", "co", "nt", "no", "k", "n"]].itertuples(index=False):
            share = DISCOUNT * k / n
            t, o = (log(max(c - DISCOUNT, 0.0) / max(m, 1) + share * p) for c, m, p in zip((ct, co), (nt, no), likely[b], strict=True))
            rows.append((pair_key(digests[a], digests[b]), t, o))
        rows.sort()
        self.pairs = np.array([r[0] for r in rows], dtype=np.uint64)
        self.pair_logs = np.array([r[1:] for r in rows], dtype=np.float32).reshape(-1, 2)
        # Scoring needs the long orders of the classes and the short ones of the shared model.
        for m in (self.toxic, self.ordinary):
            for k in range(SHARED):
                m.tables[k], m.context[k] = {}, {}
        for m in (self.toxic, self.ordinary, shared):
            m.kept.clear()
        for k in range(SHARED, ORDER):
            shared.tables[k], shared.context[k] = {}, {}
        # Equal keys and counts of all tables become one object each, also in the workers, as pickling keeps what is shared.
        same: dict = {}
        one = lambda v: same.setdefault(v, v)
        for m in (self.toxic, self.ordinary, shared):
            m.tables = [{one(k): one(n) for k, n in t.items()} for t in m.tables]
            m.context = [{one(k): one(v) for k, v in c.items()} for c in m.context]
        self.known = {one(w): v for w, v in self.known.items()}
        self.forget()

    def forget(self) -> None:
        #: Toxic and ordinary log P as the two parts of one number, which are added at once.
        self.grams: dict[str, complex] = {}
        self.forget_words()

    def forget_words(self) -> None:
        self.seen: dict[bytes, int] = {}
        self.logs = np.empty((1024, 2))
        self.digests = np.empty(1024, dtype=np.uint64)

    def gram(self, gram: str) -> complex:
        got = self.grams[gram] = complex(self.toxic.gram(gram), self.ordinary.gram(gram))
        return got

    def word(self, w: str) -> tuple[float, float]:
        """log P of a word by itself in both classes; of one seen in neither its characters decide."""
        got = self.known.get(w)
        if got is None:
            get, miss = self.grams.get, self.gram
            total = sum([get(g) or miss(g) for g in grams(w)])
            got = self.back[0] + total.real, self.back[1] + total.imag
        return got

    def learn(self, raw: bytes) -> int:
        k, w = len(self.seen), bare(raw)
        if k == len(self.digests):
            self.logs, self.digests = np.resize(self.logs, (2 * k, 2)), np.resize(self.digests, 2 * k)
        self.logs[k], self.digests[k] = self.word(w), xxhash.xxh3_64_intdigest(w)
        self.seen[raw] = k
        return k

    def chain(self, text: str | None) -> np.ndarray:
        """log P of every word after the one before: a row for each, toxic and ordinary."""
        if len(self.grams) >= self.GRAMS:
            self.grams.clear()
        if len(self.seen) >= self.KEEP:
            self.forget_words()
        ws, get, learn = tokens_of(text), self.seen.get, self.learn
        at = np.array([i if (i := get(w)) is not None else learn(w) for w in ws], dtype=np.int64)
        out = self.logs[at]
        if len(self.pairs) and len(at):
            own = self.digests[at]
            before = np.concatenate((np.array([xxhash.xxh3_64_intdigest("^")], dtype=np.uint64), own[:-1]))
            keys = pair_key(before, own)
            place = np.minimum(np.searchsorted(self.pairs, keys), len(self.pairs) - 1)
            hit = self.pairs[place] == keys
            out[hit] = self.pair_logs[place[hit]]
        return out

    def evidence(self, text: str | None) -> tuple[float, float, float, int, float, float]:
        """(strongest span, mean of the text, mean of the three strongest words, words, log P a word toxic, and ordinary)."""
        logs = self.chain(text)
        n = len(logs)
        if not n:
            return 0.0, 0.0, 0.0, 0, 0.0, 0.0
        values = np.clip(logs[:, 0] - logs[:, 1], -self.CLIP, self.CLIP)  # one word decides no text
        span = min(SPAN, n)
        total = np.concatenate(([0.0], np.cumsum(values)))
        best = float((total[span:] - total[:-span]).max() / span)
        top = np.partition(values, n - 3)[-3:] if n > 3 else values
        return best, float(values.mean()), float(top.mean()), n, float(logs[:, 0].mean()), float(logs[:, 1].mean())


def pair_key(a, b):
    """Digest of a pair of words from theirs; of numbers or of arrays."""
    if isinstance(a, int):
        return (a * _PAIR % (1 << 64)) ^ b
    return (a * np.uint64(_PAIR)) ^ b


_PAIR = 0x9E3779B97F4A7C15


def features(e: tuple[float, float, float, int, float, float]) -> list[float]:
    best, mean, top, n, *_ = e
    return [1.0, best, mean, top, math.log1p(n) / 5.0]


#: Weights before any row is seen; few rows move them little. More evidence never lowers a score, and length alone never raises it.
PRIOR = (-8.0, 0.0, 0.0, 2.0, 0.0)
LEAST, MOST = np.array([-np.inf, 0, 0, 0, -np.inf]), np.array([np.inf, np.inf, np.inf, np.inf, 0])


def fit_logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1.0, rounds: int = 100) -> np.ndarray:
    """Weights of the least penalised loss, by Newton steps that are halved until they lower it; a weight of the wrong sign is dropped."""
    prior, free = np.array(PRIOR), np.ones(len(PRIOR), dtype=bool)
    loss = lambda w: np.logaddexp(0, (1 - 2 * y) * (x @ w)).sum() + ridge / 2 * ((w - prior) ** 2).sum()
    while True:
        w = np.where(free, prior, 0.0)
        for _ in range(rounds):
            p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
            h = (x * (p * (1 - p))[:, None]).T @ x + ridge * np.eye(x.shape[1])
            down = x.T @ (y - p) - ridge * (w - prior)
            step = np.zeros_like(w)
            step[free] = np.linalg.solve(h[np.ix_(free, free)], down[free])
            before, size = loss(w), 1.0
            while size > 1e-6 and loss(w + size * step) > before - 1e-4 * size * (down @ step):
                size /= 2
            w += size * step
            if np.abs(size * step).max() < 1e-6:
                break
        wrong = free & ((w < LEAST) | (w > MOST))
        if not wrong.any():
            return w
        free &= ~wrong


#: Texts that are Python strings at once.
TEXTS_AT_ONCE = 256


def evidence_of(texts: pa.Array, scorer: Scorer) -> list[tuple[float, float, float, int, float, float]]:
    """The evidence of every text of a batch, few of them as Python strings at once."""
    return [scorer.evidence(t) for i in range(0, len(texts), TEXTS_AT_ONCE) for t in texts.slice(i, TEXTS_AT_ONCE).to_pylist()]


def held_out(doc_id: str = "doc_id") -> Column:
    return (F.crc32(F.coalesce(F.col(doc_id).cast("string"), F.lit(""))) % 4) == 2


def training_rows(docs: DataFrame, labels: DataFrame, per_class: int = MAX_PER_CLASS) -> DataFrame:
    """doc_id, toxic, text and fold (3 of 4 rows give counts, the others fit the logistic map); at most per_class a class."""
    marked = labels.where(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull() & ~held_out()).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    order = F.md5(F.concat(F.lit("t"), F.col("doc_id").cast("string")))
    picked = None
    for c in (0, 1):
        one = marked.where(F.col("toxic") == c).withColumn("o", order).orderBy("o").limit(per_class)
        picked = one if picked is None else picked.unionByName(one)
    # At most two times per_class ids and labels: a proven bound.
    return docs.select("doc_id", "text").join(F.broadcast(picked), "doc_id").select("doc_id", "toxic", "text", (F.conv(F.substring("o", 1, 4), 16, 10).cast("int") % 4).alias("fold"))


def count_pairs(rows: DataFrame) -> DataFrame:
    """(toxic, a, b, n): pairs of a word and its predecessor in the rows that give counts, summed before and after the shuffle."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def made(seen: dict[tuple[int, str, str], int]) -> pa.RecordBatch:
            column = lambda i, kind: pa.array((k[i] for k in seen), kind, size=len(seen))
            return pa.RecordBatch.from_arrays([column(0, pa.int32()), column(1, pa.string()), column(2, pa.string()), pa.array(seen.values(), pa.int64(), size=len(seen))], ["toxic", "a", "b", "n"])

        for batch in batches:
            seen: dict[tuple[int, str, str], int] = {}
            for c, text in ((c, t) for part in slices([batch]) for c, t in zip(*[part.column(k).to_pylist() for k in ("toxic", "text")], strict=True)):
                last = "^"
                for raw in tokens_of(text):
                    w = bare(raw)
                    seen[c, last, w] = seen.get((c, last, w), 0) + 1
                    last = w
                    if len(seen) >= PAIRS_AT_ONCE:
                        yield made(seen)
                        seen = {}
            yield made(seen)

    return rows.where("fold < 3").select("toxic", "text").mapInArrow(count, "toxic int, a string, b string, n long").groupBy("toxic", "a", "b").agg(F.sum("n").alias("n"))


def fit(docs: DataFrame, labels: DataFrame, per_class: int = MAX_PER_CLASS):
    """(scorer, weights) from the bounded sample, or None where one class has no rows."""
    rows = materialise(training_rows(docs, labels, per_class), "toxic-rows")
    pairs = materialise(count_pairs(rows), "toxic-pairs")
    sums = lambda c: [F.sum(F.when(F.col("toxic") == v, c).otherwise(0)) for v in (1, 0)]
    n, one = F.col("n"), F.lit(1)
    words = pairs.groupBy(F.col("b").alias("w")).agg(*[c.alias(k) for c, k in zip(sums(n) + sums(one), ("nt", "no", "kt", "ko"), strict=True)])
    each = pairs.groupBy("a", "b").agg(*[c.alias(k) for c, k in zip(sums(n), ("ct", "co"), strict=True)])
    after = each.groupBy("a").agg(F.sum("ct").alias("nt"), F.sum("co").alias("no"), F.count(one).alias("k"), F.sum(F.col("ct") + F.col("co")).alias("n"))
    often = each.where("ct > 1 OR co > 1").join(after, "a")
    if not words.where("nt > 0").limit(1).count() or not words.where("no > 0").limit(1).count():
        return None
    # The model is made in one task, from the counts of the bounded sample; the driver only passes its bytes on.
    one_table = words.select(F.lit(0).alias("kind"), F.col("w").alias("a"), F.lit(None).cast("string").alias("b"), F.array("nt", "no", "kt", "ko").alias("v")).unionByName(
        often.select(F.lit(1).alias("kind"), "a", "b", F.array("ct", "co", "nt", "no", "k", "n").alias("v"))
    )

    def build(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        whole = pa.Table.from_batches(list(batches))  # words of both classes there are

        def part(kind: int, names: list[str], counts: list[str]) -> pd.DataFrame:
            own = whole.filter(pc.equal(whole["kind"], kind)).sort_by([("a", "ascending"), ("b", "ascending")])
            values = own["v"].combine_chunks().flatten().to_numpy().reshape(-1, len(counts))
            return pd.DataFrame({c: own[c].to_pylist() for c in ("a", "b")[: len(names)]} | {c: values[:, i] for i, c in enumerate(counts)}).rename(columns=dict(zip("ab", names, strict=False)))

        yield from chunks(Scorer(part(0, ["w"], ["nt", "no", "kt", "ko"]), part(1, ["a", "b"], ["ct", "co", "nt", "no", "k", "n"])))

    made = one_table.select("kind", "a", "b", "v").repartition(1).mapInArrow(build, CHUNKS)
    shared = docs.sparkSession.sparkContext.broadcast(Packed.collect(materialise(made, "toxic-model")))

    def measure(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            yield pd.DataFrame([[float(y), *features(shared.value.get().evidence(t))] for y, t in zip(batch["toxic"], batch["text"], strict=True)], columns=list("yabcde"))

    got = rows.where("fold = 3").select("toxic", "text").mapInPandas(measure, "y double, a double, b double, c double, d double, e double").toPandas().sort_values(list("yabcde")).to_numpy()
    if len(got) < 8 or got[:, 0].min() == got[:, 0].max():
        return shared, np.array(PRIOR)
    return shared, fit_logistic(got[:, 1:], got[:, 0])


def score(docs: DataFrame, labels: DataFrame, per_class: int = MAX_PER_CLASS) -> DataFrame:
    """``docs`` with score, predicted, and the log-likelihoods a word of both classes added; one pass, no shuffle."""
    fitted = fit(docs, labels, per_class)
    names = fresh(docs.columns, *ADDED)
    if fitted is None:
        return docs.withColumns(dict(zip(names, (F.lit(0.0), F.lit(0), F.lit(0.0), F.lit(0.0)), strict=True)))
    shared, weights = fitted

    @F.arrow_udf("score double, toxic double, ordinary double")
    def judge(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        for texts in batches:
            found = evidence_of(texts, shared.value.get())
            x = np.array([features(e) for e in found]).reshape(-1, 5)
            logs = np.array([e[4:] for e in found]).reshape(-1, 2)
            del texts
            yield pa.StructArray.from_arrays([pa.array(c) for c in (1 / (1 + np.exp(-np.clip(x @ weights, -30, 30))), logs[:, 0], logs[:, 1])], ["score", "toxic", "ordinary"])
            pa.default_memory_pool().release_unused()

    (judged,) = fresh([*docs.columns, *names], "__judged")
    made = docs.withColumn(judged, judge(F.col("text")))
    of = lambda field: F.col(judged)[field]
    values = (of("score"), (of("score") >= THRESHOLD).cast("int"), of("toxic"), of("ordinary"))
    return made.select(*columns_of(docs), *[v.alias(n) for v, n in zip(values, names, strict=True)])


def report(spark, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return score(docs, table(spark, sf_dir, "labels")).select("doc_id", held_out().alias("held_out"), *ADDED)


def ordinary(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The documents that are not judged toxic, with the columns of ``docs``."""
    verdict = fresh(docs.columns, *ADDED)[1]
    return score(docs, labels).where(F.col(verdict) == 0).select(*columns_of(docs))

"""Hidden Markov language model.

Words are counted over all training rows. The ``FREQUENT`` most frequent words (by a count threshold read off the histogram of
counts) have symbols of their own; all other words share one symbol a state and are told apart by their smoothed
frequency, which does not depend on the state. So the model that every task holds has a fixed bound, and the
vocabulary, which has none, is only ever joined.

Baum-Welch: the first guess is the chain that fits the neighbouring tokens of all training rows best, counted by classes of
symbols, so that its table has a fixed bound too. Then every round runs the scaled forward and backward recursions over all
training rows, each task sums its expected counts, and a grouped sum adds them up over the partitions. Scoring runs the
scaled forward recursion over every whole text: the logarithms of its scales add up to the exact likelihood.

Defined results: a null or empty text is the end token alone; rows with the same id and text score alike; without training
rows the counts are 0 and every word is unknown; an empty table gives an empty table; extra columns are ignored.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise

STATES = 6
#: Words with a symbol of their own, at most.
FREQUENT = 100_000
#: Classes of symbols in the first guess: rare words, the end, words with a class of their own, and ranges of the others.
OWN, RANGES = 382, 128
CLASSES = 2 + OWN + RANGES
#: The first guess is settled when a round gains less than this a token (natural logarithm), or after so many rounds.
SETTLED, GUESS_ROUNDS = 1e-5, 300
ROUNDS = 2
SMOOTH = 0.1
#: Share of the emission that is kept for the word's overall frequency.
BLEND = 0.04
RARE, END = 0, 1
#: Tokens that are worked on at once, and the length from which texts wait to be worked on together.
AT_ONCE, LONG = 600_000, 1_500


def tokens_of(text: str | None) -> list[bytes]:
    return text.encode("utf-8", "replace").lower().split() if text else []


class Batch:
    """Sequences of symbols laid out by time: position t of all that are that long, longest first."""

    def __init__(self, sequences: list[np.ndarray]):
        lengths = np.array([len(s) for s in sequences])
        self.order = np.argsort(-lengths, kind="stable")
        self.lengths = lengths[self.order]
        steps = int(self.lengths[0])
        self.active = np.searchsorted(-self.lengths, -np.arange(steps), side="left")  # how many are longer than t
        self.start = np.concatenate(([0], np.cumsum(self.active)))
        self.symbols = np.empty(self.start[-1], dtype=np.int32)
        for j, i in enumerate(self.order):
            self.symbols[self.start[: lengths[i]] + j] = sequences[i]

    def forward(self, first, step, emit) -> tuple[np.ndarray, np.ndarray]:
        """(scaled forward probabilities, scales), by position."""
        e = emit[self.symbols]
        scales = np.empty(len(e))
        for t, n in enumerate(self.active):
            a, z = self.start[t], self.start[t] + n
            row = e[a:z]
            if t:
                row *= before[:n] @ step
            else:
                row *= first
            s = row.sum(axis=1)
            row /= s[:, None]
            scales[a:z] = s
            before = row
        return e, scales

    def log10(self, scales: np.ndarray) -> np.ndarray:
        """log10 likelihood of every sequence, in the order they were given."""
        logs, out = np.log10(scales), np.zeros(len(self.lengths))
        for t, n in enumerate(self.active):
            out[:n] += logs[self.start[t] : self.start[t] + n]
        back = np.empty_like(out)
        back[self.order] = out
        return back

    def expected(self, first, step, emit, starts, moves, emits) -> None:
        """Add the expected counts of these sequences."""
        alpha, scales = self.forward(first, step, emit)
        e = emit[self.symbols]
        e /= scales[:, None]
        n = self.active[0]
        beta = np.ones((n, len(first)), dtype=emit.dtype)
        later = np.empty((0, len(first)), dtype=emit.dtype)
        for t in range(len(self.active) - 1, -1, -1):
            n, a = self.active[t], self.start[t]
            if len(later):
                beta[: len(later)] = later @ step.T
                moves += step * (alpha[a : a + len(later)].T @ later)
            gamma = beta[:n]
            later = e[a : a + n] * gamma
            e[a : a + n] = alpha[a : a + n] * gamma  # from here on e holds the posteriors
        starts += e[: self.active[0]].sum(axis=0)
        for k in range(len(first)):
            emits[k] += np.bincount(self.symbols, weights=e[:, k], minlength=emits.shape[1])


def batches_of(items: Iterator[tuple[object, np.ndarray]]) -> Iterator[tuple[list, Batch]]:
    """Group sequences to about AT_ONCE tokens; long ones wait for each other."""
    held: dict[bool, list] = {False: [], True: []}
    size = {False: 0, True: 0}
    for key, seq in items:
        k = len(seq) > LONG
        held[k].append((key, seq))
        size[k] += len(seq)
        if size[k] >= AT_ONCE:
            yield [x for x, _ in held[k]], Batch([s for _, s in held[k]])
            held[k], size[k] = [], 0
    for own in held.values():
        if own:
            yield [x for x, _ in own], Batch([s for _, s in own])


class Model:
    """Symbols of the frequent words, their smoothed frequencies and the parameters of the chain."""

    def __init__(self, counts: list[tuple[bytes, int]], total: int, kinds: int, ends: int):
        self.total, self.kinds = total, kinds
        self.symbol = {w: i + 2 for i, (w, _) in enumerate(counts)}
        below = total + SMOOTH * (kinds + 1)
        share = np.zeros(len(counts) + 2)
        share[2:] = [(c + SMOOTH) / below for _, c in counts]
        share[END] = (ends + SMOOTH) / below
        share[RARE] = max(1.0 - share[1:].sum(), SMOOTH / below)
        self.share, self.below, self.known_end = share, below, int(ends > 0)
        self.base = np.log10(share)
        self.base[RARE] = 0.0
        self.set(np.full(STATES, 1 / STATES), np.full((STATES, STATES), 1 / STATES), np.tile(share, (STATES, 1)))

    def set(self, first, step, emit) -> None:
        blended = (1 - BLEND) * emit + BLEND * self.share
        self.first, self.step, self.emit = first, step, np.ascontiguousarray(blended.T)

    def update(self, starts, moves, emits) -> None:
        """New parameters from expected counts."""
        norm = lambda x: x / x.sum(axis=-1, keepdims=True)
        self.set(norm(starts + 1.0), norm(moves + 1.0), norm(emits + 0.5 * self.share))

    def sequence(self, words: list[bytes]) -> np.ndarray:
        get = self.symbol.get
        out = np.fromiter((get(w, RARE) for w in words), dtype=np.int32, count=len(words) + 0)
        return np.append(out, np.int32(END))

    def empty(self):
        k, v = STATES, len(self.share)
        return np.zeros(k), np.zeros((k, k)), np.zeros((k, v))

    def classes(self) -> np.ndarray:
        """The class of every symbol: the most frequent words have their own, the others share those of ranges of about equal weight."""
        out, words = np.arange(len(self.share)), self.share[2:]
        most = np.argsort(-words, kind="stable")[:OWN]
        out[2 + most] = 2 + np.arange(len(most))
        rest = np.setdiff1d(np.arange(len(words)), most)
        if len(rest):
            before = np.cumsum(words[rest]) - words[rest]
            out[2 + rest] = 2 + OWN + np.minimum((before / words[rest].sum() * RANGES).astype(int), RANGES - 1)
        return out

    def guess(self, pairs: np.ndarray, firsts: np.ndarray) -> None:
        """A first guess from the numbers of neighbouring classes and of the classes that texts begin with."""
        if not firsts.sum():
            return
        kind = self.classes()
        weight = np.bincount(kind, weights=self.share, minlength=CLASSES)
        rng, norm = np.random.default_rng(7), lambda x: x / x.sum(axis=-1, keepdims=True)
        emit = norm(weight * np.exp(rng.normal(0, 1.0, (STATES, CLASSES))))
        both = np.full((STATES, STATES), 0.1 / (STATES - 1))  # shares of the states of two neighbours
        np.fill_diagonal(both, 0.9)
        both /= both.sum()
        first, before = np.full(STATES, 1 / STATES), -np.inf
        for _ in range(GUESS_ROUNDS):
            likely, start = emit.T @ both @ emit, first @ emit
            fit = (pairs[pairs > 0] * np.log(likely[pairs > 0])).sum() + (firsts[firsts > 0] * np.log(start[firsts > 0])).sum()
            if fit - before < SETTLED * (pairs.sum() + firsts.sum()):
                break
            before = fit
            left = np.divide(pairs, likely, out=np.zeros_like(likely), where=pairs > 0)
            begun = np.divide(firsts, start, out=np.zeros_like(start), where=firsts > 0)
            moves, starts = both * (emit @ left @ emit.T), first * (emit @ begun)
            emits = emit * (both @ emit @ left.T + both.T @ emit @ left + first[:, None] * begun)
            first, emit = norm(starts + 1.0), norm(emits + 0.5 * weight)
            both = (moves + 1.0) / (moves + 1.0).sum()
        self.set(first, norm(both), emit[:, kind] * np.divide(self.share, weight[kind]))


def training(col: str = "doc_id"):
    return (F.crc32(F.coalesce(F.col(col).cast("string"), F.lit(""))) % 10) != 0


def count_words(docs: DataFrame) -> DataFrame:
    """(word binary, c): the counts of all words, and of the end token as an empty word, over the training rows."""

    def count(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        seen: Counter = Counter()
        for part in parts:
            for text in part["text"]:
                seen.update(tokens_of(text))
                seen[b""] += 1
                if len(seen) > 400_000:
                    yield pd.DataFrame({"word": list(seen), "n": list(seen.values())})
                    seen = Counter()
        yield pd.DataFrame({"word": list(seen), "n": list(seen.values())})

    return docs.where(training()).select("text").mapInPandas(count, "word binary, n long").groupBy("word").agg(F.sum("n").alias("c"))


def frequent_threshold(counts: DataFrame, most: int) -> int:
    """The least count c such that at most ``most`` words have c or more."""
    # First by eighths of a doubling, some hundred rows whatever the corpus, then by the counts of the one step where the bound lies.
    words, step = counts.where(F.length("word") > 0), F.floor(F.log2("c") * 8).cast("int")
    coarse = sorted(words.groupBy(step.alias("k")).agg(F.count(F.lit(1)).alias("n"), F.min("c").alias("c")).collect(), key=lambda r: -r["k"])
    held, least = 0, 1
    for r in coarse:
        if held + r["n"] > most:
            fine = sorted(words.where(step == r["k"]).groupBy("c").agg(F.count(F.lit(1)).alias("n")).collect(), reverse=True)
            least = fine[0]["c"] + 1
            for c, n in fine:
                held += n
                if held > most:
                    break
                least = c
            return int(least)
        held, least = held + r["n"], r["c"]
    return int(least)


def neighbours(docs: DataFrame, model: Model) -> tuple[np.ndarray, np.ndarray]:
    """How often a class follows another, and how often one begins a text, over all training rows."""
    shared = docs.sparkSession.sparkContext.broadcast((model, model.classes()))

    def count(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        m, kind = shared.value
        sums, held, size = np.zeros((CLASSES + 1) * CLASSES, dtype=np.int64), [], 0
        for part in parts:
            for text in part["text"]:
                own = kind[m.sequence(tokens_of(text))]
                held.append(np.concatenate(([CLASSES], own[:-1])) * CLASSES + own)  # before the first token stands a class more
                size += len(own)
                if size >= AT_ONCE:
                    sums += np.bincount(np.concatenate(held), minlength=len(sums))
                    held, size = [], 0
        if held:
            sums += np.bincount(np.concatenate(held), minlength=len(sums))
        used = np.flatnonzero(sums)
        yield pd.DataFrame({"id": used, "n": sums[used]})

    found = docs.where(training()).select("text").mapInPandas(count, "id int, n long").groupBy("id").agg(F.sum("n").alias("n")).toPandas()  # at most CLASSES * (CLASSES + 1) rows
    table = np.zeros((CLASSES + 1) * CLASSES)
    table[found["id"].to_numpy(dtype=int)] = found["n"].to_numpy()
    shared.unpersist()
    return table[: CLASSES * CLASSES].reshape(CLASSES, CLASSES), table[CLASSES * CLASSES :]


def baum_welch(docs: DataFrame, model: Model, rounds: int = ROUNDS) -> Model:
    """Rounds over all training rows; expected counts are summed in each task and then over the partitions."""
    spark, schema = docs.sparkSession, "id int, v array<double>"
    for _ in range(rounds):
        shared = spark.sparkContext.broadcast(model)

        def expect(parts: Iterator[pd.DataFrame], shared=shared) -> Iterator[pd.DataFrame]:
            m = shared.value
            starts, moves, emits = m.empty()
            rows = ((None, m.sequence(tokens_of(t))) for part in parts for t in part["text"])
            n = 0
            for _, batch in batches_of(rows):
                batch.expected(m.first, m.step, m.emit, starts, moves, emits)
                n += 1
            if n:  # negative ids: the starts, then the rows of the transitions
                yield pd.DataFrame({"id": [-1 - i for i in range(STATES + 1)], "v": [starts, *moves]})
                used = np.flatnonzero(emits.any(axis=0))
                yield pd.DataFrame({"id": used, "v": list(emits[:, used].T)})

        parts = docs.where(training()).select("text").mapInPandas(expect, schema)
        sums = parts.groupBy("id").agg(*[F.sum(F.element_at("v", k + 1)).alias(f"v{k}") for k in range(STATES)]).toPandas()
        if not len(sums):
            return model
        ids, values = sums["id"].to_numpy(), sums[[f"v{k}" for k in range(STATES)]].to_numpy()
        starts, moves, emits = model.empty()
        starts[:] = values[ids == -1][0]
        for i in range(STATES):
            moves[i] = values[ids == -2 - i][0]
        emits[:, ids[ids >= 0]] = values[ids >= 0].T
        model.update(starts, moves, emits)
        shared.unpersist()
    return model


def fit(docs: DataFrame) -> tuple[Model, DataFrame]:
    """The model and the table of all counts."""
    counts = materialise(count_words(docs), "word-counts")
    total, kinds, ends = counts.agg(F.sum("c"), F.count(F.lit(1)), F.max(F.when(F.length("word") == 0, F.col("c")))).first()
    least = frequent_threshold(counts, FREQUENT)
    top = counts.where((F.col("c") >= least) & (F.length("word") > 0)).toPandas()
    model = Model(sorted(zip(map(bytes, top["word"]), map(int, top["c"]), strict=True)), int(total or 0), int(kinds), int(ends or 0))
    model.guess(*neighbours(docs, model))
    return baum_welch(docs, model), counts


def score(docs: DataFrame) -> DataFrame:
    """One row a document: the base score over smoothed word frequencies and the model's log10 probability."""
    spark = docs.sparkSession
    docs = docs.select("doc_id", "text")
    model, counts = fit(docs)
    shared = spark.sparkContext.broadcast(model)

    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        m = shared.value

        def rows():
            for part in parts:
                for i, h, r, t in part.itertuples(index=False):
                    ws = tokens_of(t)
                    seq = m.sequence(ws)
                    rare = [ws[k] for k in np.flatnonzero(seq == RARE)]
                    yield (i, h, r, len(seq), len(seq) - len(rare) - 1 + m.known_end, float(m.base[seq].sum()), rare), seq

        for keys, batch in batches_of(rows()):
            _, scales = batch.forward(m.first, m.step, m.emit)
            out = pd.DataFrame(keys, columns=["doc_id", "held_out", "rid", "n_tokens", "n_known", "base", "rare"])
            yield out.assign(doc_id=out["doc_id"].astype("Int64"), chain=batch.log10(scales))

    marked = docs.select("doc_id", (~training()).alias("held_out"), F.xxhash64("doc_id", "text").alias("rid"), "text")
    made = materialise(marked.mapInPandas(run, "doc_id long, held_out boolean, rid long, n_tokens long, n_known long, base double, rare array<binary>, chain double"), "chain")
    # Words without a symbol: rows of no hot key, as a word that is frequent has a symbol.
    words = made.select("rid", F.posexplode("rare").alias("at", "word"))
    found = words.join(counts, "word", "left").select("rid", "at", F.coalesce("c", F.lit(0)).alias("c"))
    sums = found.groupBy("rid").agg(
        F.sum(F.log10(F.col("c") + SMOOTH)).alias("logs"),
        F.sum((F.col("c") > 0).cast("long")).alias("known"),
        F.count(F.lit(1)).alias("n"),
        F.sum((F.col("at") == 0).cast("long")).alias("copies"),  # rows repeated with id and text share a rid
    )
    each = lambda c: F.coalesce(F.col(c) / F.col("copies"), F.lit(0))
    log_below, log_rare = float(np.log10(model.below)), float(np.log10(model.share[RARE]))
    rare = each("logs") - each("n") * F.lit(log_below)
    return made.join(sums, "rid", "left").select(
        "doc_id", "held_out", "n_tokens", (F.col("n_known") + each("known")).cast("long").alias("n_known"), F.lit(model.total).cast("long").alias("train_tokens"),
        (F.col("base") + rare).alias("base_score"), (F.col("chain") + rare - each("n") * F.lit(log_rare)).alias("score"),
    )

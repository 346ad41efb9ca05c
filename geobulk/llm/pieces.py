"""SentencePiece encoding and decoding on a relational lattice.

The vocabulary comes from a model file (a parameter; nothing is trained and nothing copied). A text gets the dummy prefix, its
spaces become U+2581, and it is cut into words where no piece of the vocabulary can span: the finest of a few ways to cut is
taken under which every piece of the loaded file is one word, so the best path of a text is the chain of the best paths
of its words, however long those are.

A word's lattice is relational: its substrings of bounded length are exploded and equi-joined to the piece table, whose size is
that of the vocabulary file, and the matches, edges of the lattice, are grouped by word, all on Arrow columns next to the texts;
a Spark higher-order fold over the edges in the order of their ends finds the best path. A piece costs the logarithm of its
rank, in thousandths, so that sums are exact; a path of least cost wins, of equal paths the one whose last pieces are longest.
Pieces that a chain of others spells at a lower cost are left out of the join, as no best path holds them. A character without
a piece becomes its UTF-8 bytes.

Words that come again and again are encoded once: those that are most frequent, up to ``KNOWN_BYTES`` of them, travel with the
code as flat arrays. Which ones those are changes costs and no result. The rest is encoded in slices of ``SLICE`` rows of a
file, where it stands; the results and the documents, compressed, then meet by slice in the only shuffle of whole texts. No task
holds more than a few slices.

Defined results: null and empty texts have no pieces; rows with the same id and text are encoded alike; U+2581 in a text
decodes to a space, as in the library; an empty table gives an empty table; extra columns are carried (new names: n_units and
ids, by ``decode`` decoded; where the caller has such a column ours is n_units_2 and so on).
"""

from __future__ import annotations

import math
import pickle
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, BooleanType, IntegerType, LongType, StringType, StructField, StructType

from .common import CHUNKS, Packed, chunks, columns_of, fresh, gathered, materialise, one_batch, slices, with_locator

DEFAULT_MODEL = "/opt/tokenizers/piece_bpe_32k.model"
SPACE_MARK = "▁"
#: Bytes of words that travel with the code, counting what an entry takes besides its word.
KNOWN_BYTES, ENTRY = 32 << 20, 24
#: Rows of a file that are a slice.
SLICE = 64
#: Encoded rows that a task hands on at once: the executor holds as many outside its heap.
ROWS_OUT = 2048
#: Bits of a packed edge: shortness and id of the piece, below its cost.
COST_BITS, LENGTH_BITS, ID_BITS = 15, 5, 16
TOTAL_AT = ID_BITS + LENGTH_BITS
MOST, NO_PIECE = (1 << LENGTH_BITS) - 1, (1 << ID_BITS) - 1
BYTE_COST = 20_000
#: Positions of a word that are folded at once.
BLOCK = 128


#: A token of letters, marks and perhaps letters again, with its prefix: the words of it where classes of characters cut.
SIMPLE = f"^(?P<a>{SPACE_MARK}\\pL+)(?P<b>[^\\pL\\pM\\pN{SPACE_MARK}\\x00]+)(?P<c>\\pL*)$"


class Vocabulary:
    """Pieces with ids and costs, the ids of the 256 bytes, and the finest way to cut that no piece spans."""

    def __init__(self, model: str = DEFAULT_MODEL):
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=model)
        found = [(sp.id_to_piece(i), i) for i in range(sp.get_piece_size()) if not (sp.is_control(i) or sp.is_unknown(i) or sp.is_byte(i) or sp.is_unused(i))]
        self.pieces = [(p, i, round(1000 * math.log(rank + 2))) for rank, (p, i) in enumerate(found)]
        self.bytes = [sp.piece_to_id(f"<0x{b:02X}>") for b in range(256)]
        self.longest = max(len(p) for p, _, _ in self.pieces)
        if self.longest >= 1 << LENGTH_BITS or max(i for _, i, _ in self.pieces) >= NO_PIECE or max(c for _, _, c in self.pieces) >= 1 << COST_BITS:
            raise ValueError("the vocabulary is too large for packed edges")
        self.pattern, self.by_space = self._cuts()

    def undominated(self) -> list[tuple[str, int, int]]:
        """The pieces that some best path can hold: no chain of other pieces spells them at a lower cost."""
        costs = {p: c for p, _, c in self.pieces}

        def least(piece: str) -> int:
            best = [0] + [1 << 60] * len(piece)
            for e in range(1, len(piece) + 1):
                for s in range(e):
                    c = costs.get(piece[s:e])
                    if c is not None and best[s] + c < best[e]:
                        best[e] = best[s] + c
            return best[-1]

        return [x for x in self.pieces if least(x[0]) >= x[2]]

    def spelling(self) -> list[bytes]:
        """The bytes of every id; of those without any, none."""
        out = [b""] * (1 + max([*self.bytes, *[i for _, i, _ in self.pieces]]))
        for p, i, _ in self.pieces:
            out[i] = p.replace(SPACE_MARK, " ").encode()
        for b, i in enumerate(self.bytes):
            out[i] = bytes([b])
        return out

    def _cuts(self) -> tuple[str, bool]:
        """(pattern of a word, whether single spaces cut)."""
        inside = sorted({c for p, _, _ in self.pieces if len(p) > 1 for c in p if regex.match(r"\p{N}", c)})
        digit = f"[\\p{{N}}--[{''.join(map(regex.escape, inside))}]]" if inside else "\\p{N}"
        ways = (
            (f"(?V1){SPACE_MARK}*[\\p{{L}}\\p{{M}}]+|{SPACE_MARK}*[^\\p{{L}}\\p{{M}}{SPACE_MARK}{digit}]+|{SPACE_MARK}+|{digit}", True),
            (f"{SPACE_MARK}*[^{SPACE_MARK}]+|{SPACE_MARK}+", True),
            ("(?s).+", False),
        )
        for pattern, by_space in ways:
            find = regex.compile(pattern).findall
            if all(len(find(p)) == 1 for p, _, _ in self.pieces):
                return pattern, by_space
        raise AssertionError("one word a text always fits")


def without(texts: pa.Array, gone: pa.Array) -> pa.Array:
    """The texts, null where ``gone`` is true."""
    mask = pc.fill_null(gone, False).to_numpy(zero_copy_only=False)
    return texts.take(pa.array(np.arange(len(texts)), mask=mask)) if mask.any() else texts


class Cutter:
    """Texts as codes of distinct tokens, and the words of a token. A token is what stands between single spaces."""

    RAW = "\0"  # before a token that is a word as it stands, mark and all
    ODD = f"^ |  |{SPACE_MARK}|\\x00"  # what makes the words of a text tokens of their own

    def __init__(self, pattern: str, by_space: bool):
        self.find, self.by_space, self.by_class = regex.compile(pattern).findall, by_space, pattern.startswith("(?V1)")

    def tokens(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray, pa.Array]:
        """(code of each token, offsets of the texts among them, distinct tokens)."""
        texts = texts.cast(pa.string())
        texts = without(texts, pc.equal(texts, ""))
        if self.by_space:
            odd = pc.match_substring_regex(texts, self.ODD)
        else:
            odd = pc.is_valid(texts)
        if pc.any(odd).as_py():  # their words as tokens of their own
            rows, which = texts.to_pylist(), np.flatnonzero(odd.fill_null(False).to_numpy(zero_copy_only=False))
            for i in which:
                rows[i] = " ".join(self.RAW + w for w in self.find(SPACE_MARK + rows[i].replace(" ", SPACE_MARK)))
            texts = pa.array(rows, pa.string())
        lists = pc.split_pattern(texts, " ")
        sizes = pc.fill_null(pc.list_value_length(lists), 0).to_numpy()
        codes = lists.flatten().dictionary_encode()
        return codes.indices.to_numpy(), np.concatenate(([0], np.cumsum(sizes, dtype=np.int64))), codes.dictionary

    def words(self, tokens: pa.Array) -> tuple[np.ndarray, np.ndarray, pa.Array]:
        """(how many words each token has, their codes, distinct words)."""
        if not len(tokens):
            return np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64), tokens
        marked = pc.binary_join_element_wise(SPACE_MARK, tokens, "")
        counts = np.ones(len(tokens), dtype=np.int64)
        plain = pc.utf8_is_alpha(tokens).to_numpy(zero_copy_only=False) if self.by_class else np.zeros(len(tokens), dtype=bool)
        places, flat = [np.flatnonzero(plain)], [marked.filter(pa.array(plain))]
        rest = np.flatnonzero(~plain)
        if self.by_class and len(rest):  # letters, marks and perhaps letters again
            parts = pc.extract_regex(marked.take(pa.array(rest)), SIMPLE)
            fits = parts.is_valid().to_numpy(zero_copy_only=False)
            at, parts = rest[fits], parts.filter(pa.array(fits))
            more = pc.not_equal(parts.field("c"), "").to_numpy(zero_copy_only=False)
            counts[at] = 2 + more
            places += [at, at, at[more]]
            flat += [parts.field("a"), parts.field("b"), parts.field("c").filter(pa.array(more))]
            rest = rest[~fits]
        lists = [[t[1:]] if t[:1] == self.RAW else self.find(SPACE_MARK + t) for t in tokens.take(pa.array(rest)).to_pylist()]
        counts[rest] = [len(x) for x in lists]
        places.append(np.repeat(rest, counts[rest]))
        flat.append(pa.array([w for x in lists for w in x], pa.string()))
        order = np.argsort(np.concatenate(places), kind="stable")
        codes = pa.concat_arrays(flat).dictionary_encode()
        return counts, codes.indices.to_numpy()[order].astype(np.int64), codes.dictionary


class Known:
    """Encoded words in flat arrays."""

    def __init__(self, words: pa.Array, ids: pa.Array):
        sizes = pc.list_value_length(ids).to_numpy()
        self.words, self.size = words, sizes.astype(np.int32)
        self.start = (np.cumsum(sizes, dtype=np.int64) - sizes).astype(np.int32)
        self.ids = ids.flatten().to_numpy().astype(np.uint16)  # ids are below NO_PIECE

    def find(self, words: pa.Array) -> np.ndarray:
        """The place of every word, or -1."""
        return pc.fill_null(pc.index_in(words, value_set=self.words), -1).to_numpy()


def runs(values: np.ndarray, starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """The runs of ``values`` that begin at ``starts``, one after the other."""
    before, total = np.cumsum(sizes) - sizes, int(sizes.sum())
    # Places of 4 bytes where they fit, counted up in place: there is one for every piece of some megabytes of text.
    places = np.repeat((starts - before).astype(np.int32 if max(len(values), total) < 1 << 31 else np.int64), sizes)
    places += np.arange(total, dtype=places.dtype)
    return values[places]


class Lattice:
    """The relational half of the lattice on Arrow columns: explode substrings, equi-join them to the pieces, group edges by word.

    An edge is one number: cost, shortness and id from high to low bits, so that the least of equal cost is the longest. A lattice
    is the list of its positions after the first, each with the edges that end there.
    """

    KIND = pa.list_(pa.list_(pa.int64()))

    AT_ONCE, PLAIN = 8_000, 64

    def __init__(self, pieces: list[tuple[str, int, int]]):
        self.longest = max(len(p) for p, _, _ in pieces)
        self.pieces = pa.array([p for p, _, _ in pieces], pa.string())
        self.low = np.array([c << TOTAL_AT | MOST - len(p) << ID_BITS | i for p, i, c in pieces] + [BYTE_COST << TOTAL_AT | MOST - 1 << ID_BITS | NO_PIECE], dtype=np.int64)

    def edges(self, words: pa.Array) -> pa.Array:
        """The lattice of every word."""
        parts = [self._some(words.slice(i, self.AT_ONCE)) for i in range(0, len(words), self.AT_ONCE)]
        return pa.concat_arrays(parts) if parts else pa.array([], self.KIND)

    def _some(self, words: pa.Array) -> pa.Array:
        size = pc.utf8_length(words).to_numpy()
        order = np.argsort(-size, kind="stable")
        size, sorted_words = size[order], words.take(pa.array(order))
        n_long = int(np.searchsorted(-size, -self.PLAIN, side="left"))
        subs, word, end = [], [], []
        for i in range(n_long):  # words of any length, one by one
            text = sorted_words[i].as_py()
            spans = [(s, e) for e in range(1, len(text) + 1) for s in range(max(0, e - self.longest), e)]
            subs.append(pa.array([text[s:e] for s, e in spans], pa.string()))
            word.append(np.full(len(spans), i, dtype=np.int32))
            end.append(np.array([e for _, e in spans], dtype=np.int64))
        rest, sizes_long, size = sorted_words.slice(n_long), size[:n_long], size[n_long:]
        for e in range(1, (int(size[0]) if len(size) else 0) + 1):
            reach = rest.slice(0, int(np.searchsorted(-size, -e, side="right")))
            for s in range(max(0, e - self.longest), e):
                subs.append(pc.utf8_slice_codeunits(reach, s, e))
                word.append(np.arange(n_long, n_long + len(reach), dtype=np.int32))
                end.append(np.full(len(reach), e, dtype=np.int64))
        part = pa.concat_arrays(subs)
        found = pc.fill_null(pc.index_in(part, value_set=self.pieces), -1).to_numpy()
        word, end = np.concatenate(word), np.concatenate(end)
        kept = np.flatnonzero((found >= 0) | (pc.utf8_length(part).to_numpy() == 1))
        # Positions are numbered through all words in their own order; every position has an edge, that of its character alone.
        all_sizes = np.empty(len(words), dtype=np.int64)
        all_sizes[order] = np.concatenate((sizes_long, size))
        before = np.cumsum(all_sizes) - all_sizes
        position = before[order[word[kept]]] + end[kept] - 1
        kept = kept[np.argsort(position, kind="stable")]
        counts = np.bincount(position, minlength=int(all_sizes.sum()))
        offsets = lambda n: pa.array(np.concatenate(([0], np.cumsum(n))), pa.int32())
        return pa.ListArray.from_arrays(offsets(all_sizes), pa.ListArray.from_arrays(offsets(counts), pa.array(self.low[found[kept]], pa.int64())))


def paths(lattices: str) -> Column:
    """The best path of every lattice of a column of lattices, by Viterbi folds; a character without a piece is its place, negative.

    The state of a position is one number as well: total cost, shortness and id of its best last edge, so that an edge is added to the
    total before it as it stands, and the least sum is the state of the next position. A fold copies its state at every step: that
    of a long word is folded in blocks, which begin with the last states before them.
    """
    step = lambda h: f"concat({h}, array(array_min(transform(es, x -> ({h}[CAST(shiftright(x, {ID_BITS}) & {MOST} AS INT) + size({h}) - {MOST}] & {-(1 << TOTAL_AT)}) + x))))"
    brief = f"aggregate(w, array(0L), (h, es) -> {step('h')})"
    tail = f"IF(size(h) <= {MOST}, h, slice(h, size(h) - {MOST - 1}, {MOST}))"
    block = f"aggregate(slice(w, b * {BLOCK} + 1, {BLOCK}), {tail}, (g, es) -> {step('g')})"
    long = f"aggregate(sequence(0, CAST((size(w) - 1) div {BLOCK} AS INT)), array(0L), (h, b) -> concat(h, slice({block}, least(size(h), {MOST}) + 1, {BLOCK})))"
    best = f"transform({lattices}, w -> CASE WHEN size(w) <= {BLOCK} THEN {brief} ELSE {long} END)"
    # Back along the best edges from the last position.
    return F.expr(f"""transform({best}, best -> aggregate(best, named_struct('at', size(best) - 1, 'out', CAST(array() AS array<int>)), (a, _) -> CASE WHEN a.at > 0 THEN named_struct(
        'at', a.at - {MOST} + CAST(shiftright(best[a.at], {ID_BITS}) & {MOST} AS INT),
        'out', concat(array(IF((best[a.at] & {NO_PIECE}) = {NO_PIECE}, -a.at, CAST(best[a.at] & {NO_PIECE} AS INT))), a.out)) ELSE a END, a -> a.out))""")


def spelled(words: pa.Array, path: pa.Array, own: list[int]) -> pa.Array:
    """The ids of words from their paths: places of characters without a piece become the ids of their bytes."""
    bad = pc.less(path.flatten(), 0)
    if not pc.any(bad).as_py():
        return path
    # Only the words with such a character become Python lists.
    which = np.unique(pc.list_parent_indices(path).filter(bad).to_numpy())
    lists, texts = (x.take(pa.array(which)).to_pylist() for x in (path, words))
    mended = pa.array([[i for p in ids for i in ([p] if p >= 0 else [own[b] for b in text[-p - 1].encode()])] for ids, text in zip(lists, texts, strict=True)], path.type)
    order = np.arange(len(path))
    order[which] = len(path) + np.arange(len(which))
    return pa.concat_arrays([path, mended]).take(pa.array(order))


def encoded(words: DataFrame, vocabulary: Vocabulary) -> DataFrame:
    """words(unit), distinct -> (units, path) of some thousand words a row."""
    pieces = vocabulary.undominated()

    def explode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        made = Lattice(pieces)
        for part in slices(batches, 2000):
            edges = made.edges(part.column(0))
            one = pa.array([0, len(edges)], pa.int32())
            yield pa.RecordBatch.from_arrays([pa.ListArray.from_arrays(one, part.column(0)), pa.ListArray.from_arrays(one, edges)], ["units", "edges"])

    return words.select("unit").mapInArrow(explode, "units array<string>, edges array<array<array<long>>>").select("units", paths("edges").alias("path"))


def frequent_words(docs: DataFrame, vocabulary: Vocabulary, text: str, most: int) -> DataFrame:
    """(unit): the words counted most often, as many as fit ``most`` bytes. A word seen once in some megabytes isn't counted there."""
    pattern, by_space = vocabulary.pattern, vocabulary.by_space

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = Cutter(pattern, by_space)
        for part in gathered(batches):
            codes, _, tokens = own.tokens(part.column(0))
            if not len(tokens):
                continue
            sizes, word, distinct = own.words(tokens)
            n = np.bincount(word, weights=np.repeat(np.bincount(codes, minlength=len(tokens)), sizes), minlength=len(distinct)).astype(np.int64)
            again = np.flatnonzero(n > 1)
            yield pa.RecordBatch.from_arrays([distinct.take(pa.array(again)), pa.array(n[again])], ["unit", "n"])

    counts = materialise(docs.select(text).mapInArrow(count, "unit string, n long").groupBy("unit").agg(F.sum("n").alias("c")), "piece-counts")
    # Counts in steps of an eighth of a doubling: some hundred rows at most, whatever the corpus.
    step = F.floor(F.log2("c") * 8).cast("int")
    steps = sorted(counts.groupBy(step.alias("k")).agg(F.sum(F.octet_length("unit") + ENTRY).alias("size")).collect(), key=lambda r: -r["k"])
    least, held = 1 << 30, 0
    for r in steps:
        held += r["size"]
        if held > most:
            break
        least = r["k"]
    return counts.where(step >= least)


def known_words(docs: DataFrame, vocabulary: Vocabulary, text: str, most: int) -> Packed:
    """The frequent words and their ids, put together in one task, as they are at most ``most`` bytes."""
    own = vocabulary.bytes

    def gather(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [(part.column(0).flatten().cast(pa.string()), part.column(1).flatten()) for part in batches if part.num_rows]
        if not held:
            return
        words = pa.concat_arrays([w for w, _ in held])
        yield from chunks(Known(words, spelled(words, pa.concat_arrays([p for _, p in held]), own)))

    table = encoded(frequent_words(docs, vocabulary, text, most), vocabulary)
    made = materialise(table.repartition(1).mapInArrow(gather, CHUNKS), "known")
    return Packed.collect(made) if not made.isEmpty() else Packed(pickle.dumps(Known(pa.array([], pa.string()), pa.array([], pa.list_(pa.int32())))))


def encode(docs: DataFrame, model: str = DEFAULT_MODEL, text: str = "text", known_bytes: int = KNOWN_BYTES, check: bool = False) -> DataFrame:
    """``docs`` with n_units (words) and ids (pieces) added; with ``check`` the text gives way to round_trip, whether the ids spell it."""
    spark, vocabulary, names = docs.sparkSession, Vocabulary(model), docs.columns
    shared = spark.sparkContext.broadcast(known_words(docs, vocabulary, text, known_bytes))
    pattern, by_space = vocabulary.pattern, vocabulary.by_space
    placed, file, row = with_locator(docs)
    own_slice = F.xxhash64(file, F.floor(F.col(row) / SLICE))  # two slices with one digest would share their words, no more
    pieces, own_bytes = vocabulary.undominated(), vocabulary.bytes

    def unknown(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, known, made = Cutter(pattern, by_space), shared.value.get(), Lattice(pieces)
        for part in gathered(batches):
            codes, offsets, tokens = own.tokens(part.column(1))
            if not len(tokens):
                continue
            sizes, word, distinct = own.words(tokens)
            new = known.find(distinct) < 0
            of_token = np.concatenate(([0], np.cumsum(new[word])))
            first = np.cumsum(sizes) - sizes
            some = of_token[first + sizes] > of_token[first]  # tokens with a word that isn't known
            slice_of, which = np.unique(part.column(0).to_numpy(), return_inverse=True)
            at = np.flatnonzero(some[codes])
            pairs = np.unique(np.repeat(which, np.diff(offsets))[at].astype(np.int64) * len(tokens) + codes[at])
            of_slice, token = pairs // len(tokens), pairs % len(tokens)
            held, counts = runs(word, first[token], sizes[token]), sizes[token]
            of_slice = np.repeat(of_slice, counts)[new[held]]
            once = np.unique(of_slice * len(distinct) + held[new[held]])
            of_slice, held = once // len(distinct), once % len(distinct)
            there, n = np.unique(of_slice, return_counts=True)
            words, place = np.unique(held, return_inverse=True)  # a word of several slices is exploded and joined once
            edges = made.edges(distinct.take(pa.array(words)))
            for i in range(0, len(there), 16):
                a, b = (np.concatenate(([0], np.cumsum(n)))[[i, min(i + 16, len(there))]]).tolist()
                offsets_ = pa.array(np.concatenate(([0], np.cumsum(n[i : i + 16]))), pa.int32())
                lists = [pa.ListArray.from_arrays(offsets_, x) for x in (distinct.take(pa.array(held[a:b])), edges.take(pa.array(place[a:b])))]
                yield pa.RecordBatch.from_arrays([pa.array(slice_of[there[i : i + 16]]), *lists], ["slice", "units", "edges"])

    rare = placed.select(own_slice.alias("slice"), F.col(text)).mapInArrow(unknown, "slice long, units array<string>, edges array<array<array<long>>>")
    coded_words = rare.select("slice", F.arrays_zip("units", paths("edges").alias("ids")).alias("own"))
    found = coded_words.groupBy("slice").agg(F.flatten(F.collect_list("own")).alias("own"))

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        options = pa.ipc.IpcWriteOptions(compression="zstd")
        for batch in batches:
            key = batch.column(0).to_numpy()
            cuts = np.concatenate(([0], np.flatnonzero(np.diff(key)) + 1, [len(key)])) if len(key) else np.zeros(1, dtype=np.int64)
            rows, blobs = batch.select(range(1, batch.num_columns)), []
            for a, b in zip(cuts, cuts[1:], strict=False):
                sink = pa.BufferOutputStream()
                with pa.ipc.new_stream(sink, rows.schema, options=options) as out:
                    out.write_batch(rows.slice(a, b - a))
                blobs.append(sink.getvalue().to_pybytes())
            yield pa.RecordBatch.from_arrays([pa.array(key[cuts[:-1]], pa.int64()), pa.array(blobs, pa.binary())], ["slice", "rows"])

    packed = placed.select(own_slice.alias("slice"), *[c.alias(f"c{i}") for i, c in enumerate(columns_of(docs))]).mapInArrow(pack, "slice long, rows binary")
    joined = packed.join(found.hint("shuffle_hash"), "slice", "left").select("rows", "own")
    place, spelling = names.index(text), vocabulary.spelling() if check else []

    def assemble(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, known = Cutter(pattern, by_space), shared.value.get()

        def coded(held: list[pa.RecordBatch], more: list[pa.Array]) -> pa.RecordBatch:
            part = one_batch(held)
            codes, offsets, tokens = own.tokens(part.column(place))
            sizes, word, distinct = own.words(tokens)
            at = known.find(distinct)
            new = np.flatnonzero(at < 0)
            values = known.ids
            start, size = (x[at].astype(np.int64) if len(x) else np.zeros(len(at), dtype=np.int64) for x in (known.start, known.size))
            if len(new):
                extra = pa.concat_arrays(more)
                spelt = spelled(extra.field("units"), extra.field("ids"), own_bytes)
                got = pc.index_in(distinct.take(pa.array(new)), value_set=extra.field("units")).to_numpy().astype(np.int64)  # all are there
                length = pc.list_value_length(spelt).to_numpy().astype(np.int64)
                start[new], size[new] = (np.cumsum(length) - length + len(values))[got], length[got]
                values = np.concatenate((values, spelt.flatten().to_numpy().astype(np.uint16)))
            # Pieces of the distinct tokens first, then of the texts.
            length = size[word]
            pieces, until = runs(values, start[word], length), np.concatenate(([0], np.cumsum(length)))
            first = np.cumsum(sizes) - sizes
            begin, of_token = until[first], until[first + sizes] - until[first]
            total = np.concatenate(([0], np.cumsum(of_token[codes])))[offsets]
            units = np.concatenate(([0], np.cumsum(sizes[codes])))[offsets]
            ids = pa.ListArray.from_arrays(pa.array(total, pa.int32()), pa.array(runs(pieces, begin[codes], of_token[codes]).astype(np.int32), pa.int32()))
            if not check:
                return pa.RecordBatch.from_arrays([*part.columns, pa.array(np.diff(units), pa.int64()), ids], [*part.schema.names, "n_units", "ids"])
            same = pc.equal(texts_of(ids, pa.array(spelling, pa.binary())), pc.fill_null(part.column(place), ""))
            rest = [k for k in range(part.num_columns) if k != place]
            return pa.RecordBatch.from_arrays([*[part.column(k) for k in rest], pa.array(np.diff(units), pa.int64()), ids, same], [*[part.schema.names[k] for k in rest], "n_units", "ids", "round_trip"])

        held, more, bytes_ = [], [], 0
        for batch in batches:
            for blob, found in zip(batch.column("rows"), batch.column("own"), strict=True):
                rows = pa.ipc.open_stream(blob.as_buffer()).read_all().combine_chunks().to_batches()
                held += rows
                bytes_ += sum(r.nbytes for r in rows)
                if found.is_valid:
                    more.append(found.values)
                if bytes_ >= 18 << 20:
                    yield from slices([coded(held, more)], ROWS_OUT)
                    held, more, bytes_ = [], [], 0
        if held:
            yield from slices([coded(held, more)], ROWS_OUT)

    kept = [(f"c{i}", f) for i, f in enumerate(docs.schema.fields) if not check or i != place]
    added = [StructField("n_units", LongType()), StructField("ids", ArrayType(IntegerType()))] + [StructField("round_trip", BooleanType())] * check
    schema = StructType([*[StructField(c, f.dataType) for c, f in kept], *added])
    own_names = [f.name for _, f in kept]
    return joined.mapInArrow(assemble, schema).toDF(*own_names, *fresh(own_names, *[f.name for f in added]))


def texts_of(ids: pa.Array, spelling: pa.Array) -> pa.Array:
    """The texts that lists of ids spell, with bytes that are no text replaced; empty where there is no list."""
    sizes = pc.fill_null(pc.list_value_length(ids), 0).to_numpy()
    offsets = pa.array(np.concatenate(([0], np.cumsum(sizes))), pa.int32())
    joined = pc.binary_join(pa.ListArray.from_arrays(offsets, spelling.take(ids.flatten())), pa.scalar(b"", pa.binary()))
    try:
        texts = joined.cast(pa.string())
    except pa.ArrowInvalid:
        texts = pa.array([x.decode("utf-8", "replace") for x in joined.to_pylist()], pa.string())
    return pc.utf8_slice_codeunits(texts, 1)


def decode(coded: DataFrame, model: str = DEFAULT_MODEL, ids: str = "ids") -> DataFrame:
    """``coded`` with the text that its ids spell as column decoded; null where there are no ids."""
    spelling, names, place = Vocabulary(model).spelling(), coded.columns, coded.columns.index(ids)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = pa.array(spelling, pa.binary())
        for part in gathered(batches):
            texts = without(texts_of(part.column(place), table), pc.is_null(part.column(place)))
            yield pa.RecordBatch.from_arrays([*part.columns, texts], [*part.schema.names, "decoded"])

    fields = [StructField(f"c{i}", f.dataType) for i, f in enumerate(coded.schema.fields)]
    return coded.toDF(*[f.name for f in fields]).mapInArrow(run, StructType([*fields, StructField("decoded", StringType())])).toDF(*names, *fresh(names, "decoded"))


def report(docs: DataFrame, model: str = DEFAULT_MODEL) -> DataFrame:
    """doc_id, n_units, n_pieces, whether decoding gives the text back, and the ids."""
    spelt = encode(docs.select("doc_id", "text"), model, check=True)
    return spelt.select("doc_id", "n_units", F.size("ids").cast("long").alias("n_pieces"), "round_trip", "ids")

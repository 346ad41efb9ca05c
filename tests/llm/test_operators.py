"""Edge cases, brute-force versions and round trips of the training-data operators."""

import pickle
import re
import tracemalloc
import zlib
from collections import Counter
from hashlib import md5, sha256
from math import log10

import duckdb
import numpy as np
import pandas as pd
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from geobulk.llm import common, components, exact_dedup, hmm, html_extract, licenses, mixing, pieces, pii, quality, queries, sketch_dedup, toxicity
from tests.oracle import duck, same

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
LONG = "word " * 30_000


def rows(*texts, first=1):
    return [(first + k, t, "en", f"s{k % 3}", len(t or "")) for k, t in enumerate(texts)]


@pytest.fixture(scope="module")
def edge(spark):
    """Nulls in any column, empty and long texts, repeated rows, and columns whose names clash with internal ones."""
    plain = [None, "", " \n\t ", "Hello there, this is a line of text.", "hello THERE, this is a line of text.", LONG, "a b c", "a b c", "1" * 20_000, "x" * 20_000]
    made = rows(*plain) + [rows("again and again.", first=50)[0]] * 3 + [(None, "no id.", None, None, None), (None, None, None, None, None)]
    df = spark.createDataFrame(made, SCHEMA)
    return df.withColumns({"words": F.lit(1), "size": F.lit(2), "key": F.lit("k"), "n": F.lit(3)})


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.mark.parametrize("name", sorted(queries.ORACLES))
def test_queries_equal_duckdb(spark, sf_dir, name):
    same(queries.QUERIES[name](spark, sf_dir), duck(sf_dir).sql(queries.ORACLES[name]))


def test_quality_edges(edge, none):
    got = {r["doc_id"]: r for r in quality.measure(edge).collect()}
    assert got[1]["n_words"] == got[2]["n_words"] == got[3]["n_words"] == 0 and got[1]["base_failed"] and not got[1]["kept"]
    assert (got[6]["n_words"], got[6]["n_repeat_words"], got[6]["base_failed"]) == (30_000, 30_000, True)
    assert quality.measure(none).count() == 0
    cleaned = quality.clean(edge).where("doc_id = 4").first()
    assert cleaned["cleaned_text"] == "Hello there, this is a line of text." and cleaned["line_kept"]


def test_quality_rules(spark):
    text = "Home | News | About | Contact\nThis is a proper sentence of the text, and it ends.\nAll rights reserved.\n%%% *** ### $$$\nWOW!! BUY!! NOW!!"
    row = quality.clean(spark.createDataFrame([(1, text)], "doc_id long, text string")).first()
    assert (row["n_lines"], row["n_good_lines"], row["cleaned_text"]) == (5, 1, "This is a proper sentence of the text, and it ends.")


def test_quality_rules_know_four_languages(spark):
    lines = ["Alle Rechte vorbehalten.", "Cliquez ici pour voir la suite.", "Todos los derechos reservados.", "Kontakt und mehr.", "Este es un texto normal."]
    row = quality.clean(spark.createDataFrame([(1, "\n".join(lines))], "doc_id long, text string")).first()
    assert row["cleaned_text"] == lines[-1] and row["n_lines"] == 5


def test_pii_edges(spark, edge, none):
    assert pii.report(none).count() == 0
    assert pii.report(edge).count() == edge.count()
    text = "é mail a@b.c_d@e.fg, ip 1.2.3.4.5 and 999.1.1.1, card 4111 1111 1111 1111, tel +1 (234) 555-1234."
    docs = spark.createDataFrame([(1, text), (1, "other text with the same id"), (2, "9" * 50_000), (3, "a." * 20_000 + "@" * 500), (4, "+" + "1 " * 30_000)], "doc_id long, text string")
    got = {(r["doc_id"], r["n_email"]): r for r in pii.report(docs).collect()}
    row = got[1, 2]
    found = [text[int(s) : int(e)] for k, s, e in (x.split(":") for x in row["spans"].split(","))]
    assert found == ["a@b.c", "_d@e.fg", "1.2.3.4", "4111 1111 1111 1111", "+1 (234) 555-1234"]
    assert (row["n_ip"], row["n_card"], row["n_phone"]) == (1, 1, 1) and row["base_sha256"] == sha256(row["spans"].encode()).hexdigest()
    assert (1, 0) in got and (2, 0) in got


def test_pii_patterns_discover(spark):
    seeds = [(k, f"some words password={md5(str(k).encode()).hexdigest()[:18]} more") for k in range(12)]
    docs = spark.createDataFrame(seeds + [(100, "see password=hunter2x now"), (101, "nothing 12345678 here")], "doc_id long, text string")
    got = {r["doc_id"]: r["spans"] for r in pii.report(docs).collect()}
    assert got[100] == "secret:13:21" and got[101] == "" and got[0].startswith("secret:20:")


def test_pii_long_text(spark):
    """Many thousand matches of every kind in one text."""
    n = 10_000
    text = " ".join(f"mail a{i}@b{i}.com ip 10.0.{i % 250}.{i % 199} card 4111 1111 1111 1111, tel +1 (234) 555-1234, id x{i}y77" for i in range(n))
    row = pii.report(spark.createDataFrame([(1, text)], "doc_id long, text string")).first()
    assert (row["n_email"], row["n_ip"], row["n_card"], row["n_phone"]) == (n, n, n, n)
    k, s, e = row["spans"].rsplit(",", 1)[1].split(":")
    assert k == "phone" and text[int(s) : int(e)] == "+1 (234) 555-1234"


def test_pii_spaced_identifiers_are_seeds_and_slots(spark):
    seeds = [(k, f"ring Büro: +49 (0{k:02d}) 555-77{k:02d} now") for k in range(10, 30)]
    docs = spark.createDataFrame(seeds + [(100, "ring Büro: (030) 555 7713 now"), (101, "ring them: (030) 555 7713 now")], "doc_id long, text string")
    got = {r["doc_id"]: r["spans"] for r in pii.report(docs).collect()}
    assert got[100] == "phone:11:25" and got[101] == "" and got[10] == "phone:11:29"


def test_license_edges_and_suppression(spark, edge, none):
    assert licenses.report(none).count() == 0 and licenses.report(edge).count() == edge.count()
    text = "Licensed under the GNU General Public License, version 3. See Apache-License and CC BY-NC 4.0"
    docs = spark.createDataFrame([(1, text)], "doc_id long, text string")
    row = licenses.scan(docs).first()
    assert row["n_base"] == 3 and row["base_labels"] == "apache,cc-by,gpl" and (row["first_word"], row["last_word"]) == (3, 13)
    labels = row["labels"].split(",")
    assert "gpl-3.0" in labels and "cc-by-nc-4.0" in labels and "gpl-any" not in labels and "cc-by-nc" not in labels
    assert len(licenses.rules()) > 200


LICENSED = {
    "This photo is CC BY-SA.": "cc-by-sa",
    "Released under CC BY-NC.": "cc-by-nc",
    "Licensed under the LGPL v2.1 license": "lgpl-2.1",
    "SPDX-License-Identifier: LGPL-2.1": "lgpl-2.1",
    "released under LGPL version 3": "lgpl-3.0",
    "SPDX-License-Identifier: AGPL-3.0-only": "agpl-3.0",
    "Creative Commons Zero 1.0": "cc0-1.0",
    "GPL version 2": "gpl-2.0",
    "GNU GPL version 3": "gpl-3.0",
    "the Expat licence": "mit-expat",
    "in the public\ndomain": "public-domain",
    "MIT No-Attribution": "mit-0",
    "a cc0-dedication": "cc0-1.0",
}


def test_license_prefilter_loses_nothing(spark, sf_dir, monkeypatch):
    docs = spark.createDataFrame(list(enumerate(LICENSED)), "doc_id long, text string")
    docs = docs.unionByName(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
    scanned = lambda: sorted(map(repr, licenses.report(docs).collect()))
    labels = {r["doc_id"]: r["labels"].split(",") for r in licenses.report(docs.limit(len(LICENSED))).collect()}
    assert all(label in labels[k] for k, label in enumerate(LICENSED.values()))
    filtered, made = scanned(), licenses.rules()
    monkeypatch.setattr(licenses, "GATE", "")
    monkeypatch.setattr(licenses, "RAW_GATE", "")
    monkeypatch.setattr(licenses, "rules", lambda: [(*r[:4], "", r[5]) for r in made])
    assert filtered == scanned()


def spelled(name):
    """All texts that a name of a family matches: optional parts, alternatives and sets of letters written out."""
    parsed = re._parser.parse(name)

    def texts(items):
        found = [""]
        for op, arg in items:
            kind = str(op)
            if kind == "LITERAL":
                more = [chr(arg)]
            elif kind == "IN":
                more = [chr(c) for _, c in arg]
            elif kind == "BRANCH":
                more = [t for part in arg[1] for t in texts(part)]
            elif kind == "SUBPATTERN":
                more = texts(arg[3])
            else:
                assert kind == "MAX_REPEAT" and arg[:2] == (0, 1)
                more = ["", *texts(arg[2])]
            found = [a + b for a in found for b in more]
        return found

    return texts(parsed)


def test_license_keywords_are_in_every_match():
    for line in licenses.FAMILIES:
        name, keyword = line[line.index("|") + 1 : line.rindex("|")], line.rsplit("|", 1)[1]
        for text in spelled(name):
            assert keyword in text and re.search(licenses.GATE, f" {text}x") and re.search(licenses.RAW_GATE, text), (line, text)


def water(sizes, weights, share, epochs):
    """Redistribute by weight until none is above its cap."""
    total, open_, fixed = share * sum(sizes), set(range(len(sizes))), {}
    while open_:
        left, weight = total - sum(fixed.values()), sum(weights[i] for i in open_)
        over = [i for i in open_ if left * weights[i] / weight > epochs * sizes[i]]
        if not over:
            return [fixed.get(i, left * weights[i] / weight) for i in range(len(sizes))]
        for i in over:
            fixed[i] = epochs * sizes[i]
            open_.discard(i)
    return [fixed[i] for i in range(len(sizes))]


def test_mixing_targets_and_reruns(spark, edge, none):
    sizes = [10, 500, 20, 3000, 0, 70]
    df = spark.createDataFrame([(f"s{k}", n) for k, n in enumerate(sizes)], "source string, source_size long")
    got = [r["target"] for r in mixing.targets(df, (5, 2, 1), 1.5, 2.0).orderBy("source").collect()]
    assert np.allclose(got, water(sizes, [5, 2, 1, 5, 2, 1], 1.5, 2.0))
    assert mixing.report(none).count() == 0
    a = sorted(map(tuple, mixing.report(edge).collect()), key=repr)
    assert a == sorted(map(tuple, mixing.report(edge.repartition(7)).collect()), key=repr) and len(a) == edge.count()
    assert all(r[4] <= 2 * r[1] for r in a)


CLASHING = ("target", "cut", "whole", "source_size", "cut_in", "fill0", "gap", "size", "key", "times", "copy", "plan_source", "c0", "rid", "score", "predicted", "file", "row", "digest", "__file", "__row", "__rid", "node", "_metadata", "n_units", "ids")


def test_clashing_names_are_carried(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").limit(80)
    for name in CLASHING:
        docs = docs.withColumn(name, F.lit(name))
    docs = spark.createDataFrame(docs.collect(), docs.schema)
    marks = spark.read.parquet(f"{sf_dir}/labels.parquet")
    for made in (mixing.sample(docs), exact_dedup.deduplicate(docs), sketch_dedup.deduplicate(docs), toxicity.ordinary(docs, marks)):
        assert made.columns == docs.columns
        assert all(r[name] == name for r in made.collect() for name in CLASHING)
    assert toxicity.score(docs, marks).columns[-4:] == ["score_2", "predicted_2", "log_toxic", "log_ordinary"]
    assert mixing.mix(docs).columns[-4:] == ["size_2", "source_size_2", "target_2", "times_2"]


def test_mixing_hits_targets(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    got = mixing.report(docs).join(docs.select("doc_id", "source"), "doc_id").groupBy("source").agg(F.sum("taken").alias("taken"), F.first("target").alias("target"), F.max("size").alias("most")).collect()
    assert all(r["taken"] <= r["target"] + 1e-6 and r["target"] - r["taken"] <= r["most"] for r in got)
    times = mixing.sample(docs).groupBy("doc_id").count()
    assert times.agg(F.max("count")).first()[0] <= 2


def test_toxicity_learns_and_leaves_edges(spark, edge, none):
    bad, good = ["idiot moron", "stupid loser", "pathetic clown"], ["nice day", "good work", "fine river"]
    base = "the of and to in is that it was for".split()
    rng = np.random.default_rng(3)
    docs, labels = [], []
    for k in range(400):
        toxic = int(k % 4 == 0)
        words = list(rng.choice(base, 40))
        words.insert(int(rng.integers(40)), str(rng.choice(bad if toxic else good)))
        docs.append((k, " ".join(words)))
        labels.append((k, 1, toxic))
    d, marks = spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, quality int, toxic int")
    got = toxicity.score(d, marks).select("doc_id", "score", toxicity.held_out().alias("h")).collect()
    held = [r for r in got if r["h"]]
    assert held and all(r["h"] == (zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2) for r in got)
    assert all((r["score"] >= 0.3) == (r["doc_id"] % 4 == 0) for r in held)
    scored = toxicity.score(edge, marks)
    assert scored.count() == edge.count() and scored.where("score < 0 OR score > 1 OR score IS NULL").count() == 0
    assert toxicity.score(none, marks).count() == 0


def test_toxicity_ranks_held_out_rows_with_few_labels(spark, sf_dir):
    """64 labelled rows to learn from, 9 of them toxic: toxic held-out rows still come first more often than not."""
    toxic = spark.read.parquet(f"{sf_dir}/labels.parquet").where("toxic IS NOT NULL").groupBy("doc_id").agg(F.max("toxic").alias("y"))
    got = toxicity.report(spark, sf_dir).where("held_out").join(toxic, "doc_id").select("y", "score").collect()
    one, zero = ([r["score"] for r in got if r["y"] == v] for v in (1, 0))
    assert sum((a > b) + (a == b) / 2 for a in one for b in zero) > 0.5 * len(one) * len(zero)
    x, y = np.array([[1.0, e, e, e, 1 - e] for e in (0.9, 0.1, 0.8, 0.2)]), np.array([0.0, 1.0, 0.0, 1.0])
    w = toxicity.fit_logistic(x, y)
    assert (w[1:4] >= 0).all() and w[4] <= 0


def test_toxicity_tables_share_their_keys():
    words = pd.DataFrame({"w": ["idiotic", "river"], "nt": [3, 2], "no": [1, 4], "kt": [1, 1], "ko": [1, 1]})
    pairs = pd.DataFrame([], columns=["a", "b", "ct", "co", "nt", "no", "k", "n"])
    made = pickle.loads(pickle.dumps(toxicity.Scorer(words, pairs), pickle.HIGHEST_PROTOCOL))
    tables = [t for m in (made.toxic, made.ordinary) for t in (*m.tables, *m.context)]
    keys = [k for t in tables for k in t]
    assert keys and len({id(k) for k in keys}) == len(set(keys))


def peak_mb(f):
    """(what ``f`` returns, the most MB of Python and numpy objects meanwhile)."""
    tracemalloc.start()
    try:
        return f(), tracemalloc.get_traced_memory()[1] / 1e6
    finally:
        tracemalloc.stop()


def test_workers_hold_little_at_once():
    # Texts to be judged: few of a batch are Python strings at once.
    texts = pa.array([f"{i} " * 400 for i in range(5000)] + [None])
    scorer = type("Scorer", (), {"evidence": staticmethod(lambda t: (0.0 if t is None else float(t.split()[0]),))})
    got, mb = peak_mb(lambda: toxicity.evidence_of(texts, scorer))
    assert [e[0] for e in got] == [*range(5000), 0] and mb < 3 < texts.nbytes / 1e6
    # A group of rows: what it was made of is gone when it is handed on.
    before, size = pa.total_allocated_bytes(), 1 << 20
    made = (pa.RecordBatch.from_arrays([pa.array([bytes([i]) * (size // 64)] * 64)], ["text"]) for i in range(8))
    held = [(g.num_rows, pa.total_allocated_bytes() - before) for g in common.gathered(made, size=2 * size, rows=64)]
    assert sum(n for n, _ in held) == 512 and max(b for _, b in held) < 3.5 * size
    # Ids of many words: only words with a character of no piece become Python lists.
    n = 100_000
    words, path = pa.array(["ab"] * n + ["xé", "é", ""]), pa.array([[1, 2]] * n + [[7, -2], [-1], []], pa.list_(pa.int32()))
    got, mb = peak_mb(lambda: pieces.spelled(words, path, list(range(1000, 1256))))
    assert got.slice(n).to_pylist() == [[7, 1195, 1169], [1195, 1169], []] and got.slice(0, n).equals(path.slice(0, n)) and mb < 5
    # Runs of values: one place of 4 bytes a value, and the counter added to it.
    values, sizes = np.arange(1000, dtype=np.uint16), np.full(1000, 1000)
    got, mb = peak_mb(lambda: pieces.runs(values, np.zeros(1000, dtype=np.int64), sizes))
    assert len(got) == 1_000_000 and (got.reshape(1000, 1000) == values).all() and mb < 12
    assert pieces.runs(values, np.array([5, 0, 998]), np.array([2, 0, 2])).tolist() == [5, 6, 998, 999]


def test_toxicity_counts_whole_texts(spark, monkeypatch):
    rows = spark.createDataFrame([(1, "calm water " * 3000 + "idiot moron", 0), (1, "calm water", 1), (1, "not counted", 3), (0, None, 2)], "toxic int, text string, fold int")
    want = {(1, "^", "calm"): 2, (1, "calm", "water"): 3001, (1, "water", "calm"): 2999, (1, "water", "idiot"): 1, (1, "idiot", "moron"): 1}
    counted = lambda: {(r["toxic"], r["a"], r["b"]): r["n"] for r in toxicity.count_pairs(rows).collect()}
    assert counted() == want
    monkeypatch.setattr(toxicity, "PAIRS_AT_ONCE", 2)
    assert counted() == want


def kneser_ney(pairs):
    """Probabilities by the textbook's sums: p(b | a) of a class for pairs {(class, a, b): n}, words backing off to characters."""
    d, order, classes = toxicity.DISCOUNT, toxicity.ORDER, (1, 0)
    words = {w for _, _, w in pairs}
    alphabet = len({c for w in words for c in w}) + 2

    def characters(count):
        levels = [Counter() for _ in range(order)]
        for w, n in count.items():
            for g in toxicity.grams(w):
                levels[-1][g] += 1 + int(np.log2(n))
        for k in range(order - 2, -1, -1):
            for g in levels[k + 1]:
                levels[k][g[1:]] += 1
        return levels

    def step(levels, gram, p, lo, hi):
        for k in range(lo, hi):
            part = gram[order - 1 - k :]
            same = {g: n for g, n in levels[k].items() if g[:-1] == part[:-1]}
            if not same:
                return p
            total = sum(same.values())
            p = max(same.get(part, 0) - d, 0) / total + d * len(same) / total * p
        return p

    own = {c: Counter() for c in classes}
    for (c, _, b), n in pairs.items():
        own[c][b] += n
    both, each = characters(own[1] + own[0]), {c: characters(own[c]) for c in classes}
    kinds = {c: Counter(b for k, _, b in pairs if k == c) for c in classes}

    def word(c, w):
        spelt = 1.0
        for g in toxicity.grams(w):
            spelt *= step(each[c], g, step(both, g, 1 / alphabet, 0, toxicity.SHARED), toxicity.SHARED, order)
        total = sum(kinds[c].values())
        return max(kinds[c][w] - d, 0) / total + d * len(kinds[c]) / total * spelt

    def pair(c, a, b):
        if max(pairs.get((1, a, b), 0), pairs.get((0, a, b), 0)) < 2:
            return word(c, b)
        n = sum(m for (k, x, _), m in pairs.items() if k == c and x == a)
        share = d * len({y for _, x, y in pairs if x == a}) / sum(m for (_, x, _), m in pairs.items() if x == a)
        return max(pairs.get((c, a, b), 0) - d, 0) / max(n, 1) + share * word(c, b)

    return pair


def test_toxicity_likelihoods_equal_kneser_ney(spark):
    toxic, plain = ["you idiot go away", "you idiot moron", "such an idiot you are"], ["you are nice", "the river is nice", "an old river runs away", "you are nice"]
    base = toxic * 3 + plain * 3
    docs, k = [], 0
    for t in base * 6:  # rows that may be learnt from and give counts
        while zlib.crc32(str(k).encode()) % 4 == 2:
            k += 1
        docs.append((k, t))
        k += 1
    d = spark.createDataFrame(docs, "doc_id long, text string")
    marks = spark.createDataFrame([(i, 1, int(t in toxic)) for i, t in docs], "doc_id long, quality int, toxic int")
    rows = toxicity.training_rows(d, marks)
    pairs = {(r["toxic"], r["a"], r["b"]): r["n"] for r in toxicity.count_pairs(rows).collect()}
    p = kneser_ney(pairs)
    asked = spark.createDataFrame([(10_000_001, "You idiot are nice"), (10_000_002, "the idiots RIVER, you are!"), (10_000_003, "zzz"), (10_000_004, "")], "doc_id long, text string")
    for r in toxicity.score(d.unionByName(asked), marks).where("doc_id >= 10000000").collect():
        ws = [toxicity.bare(w) for w in toxicity.tokens_of(r["text"])]
        for c, got in ((1, r["log_toxic"]), (0, r["log_ordinary"])):
            want = np.mean([np.log(p(c, a, b)) for a, b in zip(["^", *ws], ws, strict=False)]) if ws else 0.0
            assert abs(got - want) < 1e-5, (r["text"], c)


def test_html_cut_is_minimal():
    rng = np.random.default_rng(5)
    for _ in range(200):
        n = int(rng.integers(1, 9))
        odds = rng.normal(0, 2, n).round(3).tolist()
        edges = [(a, b, float(rng.uniform(0, 2).__round__(3))) for a in range(n) for b in range(a + 1, n) if rng.random() < 0.5]
        cost = lambda label: sum(abs(o) for o, x in zip(odds, label, strict=True) if x != (o >= 0)) + sum(w for a, b, w in edges if label[a] != label[b])  # noqa: B023, E731
        best = min(cost([m >> k & 1 == 1 for k in range(n)]) for m in range(1 << n))
        assert abs(cost(html_extract.minimum_cut(odds, edges)) - best) < 1e-6


def test_html_pages(spark, none):
    page = "<head><title>t</title></head><body><nav><a href=x>Home</a></nav><div class='ad'>Buy now today.</div><article><h1>A &amp; B</h1><p>First\n one<br>of two.<p>Second <b>bold</b> text.</article><section class=comments><p>I disagree with all of it.</p></section><footer>&copy; me</footer><script>var a='<p>';</script>"
    assert html_extract.main_text(page) == "A & B\n\nFirst one of two.\n\nSecond bold text."
    assert html_extract.main_text(None) == html_extract.main_text("") == "" and html_extract.main_text("just text & more") == "just text & more"
    assert html_extract.main_text("<div>" * 5000 + "deep words") == "deep words"
    df = spark.createDataFrame([(1, None), (2, page)], "page_id long, html string").withColumn("words", F.lit(1))
    got = {r["page_id"]: (r["text"], r["n_chars"]) for r in html_extract.extract(df).collect()}
    assert got[1] == ("", 0) and got[2][1] == len(got[2][0])


def test_html_names_attributes_and_edges(spark):
    text = "Whole real article text, with a sentence."
    for page in (f"<article class='more'><p>{text}</article>", f"<div class=more><article><p>{text}</article></div>", f"<p title=it's>{text}</p>", f"<p data-x='a>b'>{text}</p>", f"<div id=side><main>{text}</main></div>"):
        assert html_extract.main_text(page) == text, page
    assert html_extract.main_text(f"<main><p>{text}</p></main><section class=comments><article><p>I do not agree with this at all.</p></article></section>") == text
    assert html_extract.main_text(f"<main><p>{text}</p><article class='comment'><p>I do not agree with this at all.</p></article></main>") == text
    assert html_extract.main_text("<a b=\"" * 3000) is not None
    df = spark.createDataFrame([(1, None, "mine"), (2, f"<p>{text}", "mine"), (2, f"<p>{text}", "mine")], "page_id long, html string, text string")
    got = html_extract.extract(df)
    assert got.columns == ["page_id", "html", "text", "text_2", "n_chars"] and sorted((r["page_id"], r["text"], r["text_2"]) for r in got.collect()) == [(1, "mine", ""), (2, "mine", text), (2, "mine", text)]
    assert html_extract.extract(df.limit(0)).count() == 0


def test_forward_recursion_is_exact():
    rng = np.random.default_rng(1)
    k, v = 3, 5
    first, step, emit = rng.dirichlet(np.ones(k)), rng.dirichlet(np.ones(k), k), rng.dirichlet(np.ones(v), k).T.copy()
    sequences = [rng.integers(0, v, n).astype(np.int32) for n in (1, 4, 2, 6, 4)]
    batch = hmm.Batch(sequences)
    got = batch.log10(batch.forward(first, step, emit)[1])
    for s, value in zip(sequences, got, strict=True):
        total = 0.0
        for path in np.ndindex(*[k] * len(s)):
            p = first[path[0]] * emit[s[0], path[0]]
            for a, b, o in zip(path, path[1:], s[1:], strict=False):
                p *= step[a, b] * emit[o, b]
            total += p
        assert abs(value - log10(total)) < 1e-9
    starts, moves, emits = np.zeros(k), np.zeros((k, k)), np.zeros((k, v))
    batch.expected(first, step, emit, starts, moves, emits)
    assert abs(starts.sum() - 5) < 1e-9 and abs(moves.sum() - sum(len(s) - 1 for s in sequences)) < 1e-9
    assert np.allclose(emits.sum(axis=0), np.bincount(np.concatenate(sequences), minlength=v))


def test_frequent_threshold(spark):
    rng = np.random.default_rng(12)
    counts = [*rng.zipf(1.4, 400).clip(1, 10**6).tolist(), 5, 5, 5, 7, 7]
    table = spark.createDataFrame([(f"w{k}".encode(), int(c)) for k, c in enumerate(counts)] + [(b"", 10**9)], "word binary, c long")
    for most in (0, 1, 3, 10, 57, 120, 404, 405, 1000):
        got = hmm.frequent_threshold(table, most)
        fits = [c for c in sorted(set(counts)) if sum(x >= c for x in counts) <= most]
        assert sum(x >= got for x in counts) == (sum(x >= fits[0] for x in counts) if fits else 0), most


def test_links_of_all_rounds_are_one_scan(spark, monkeypatch):
    real, leaves = sketch_dedup.components, []

    def noted(links, *args):
        leaves.append(links._jdf.queryExecution().optimizedPlan().collectLeaves().size())
        return real(links, *args)

    monkeypatch.setattr(sketch_dedup, "components", noted)
    words = [f"word{i}" for i in range(60)]
    docs = spark.createDataFrame([(i, " ".join([*words[: 59 - i], "odd", *words[60 - i :]]) if i < 3 else f"text {i} of its own words {i * 7}") for i in range(9)], "doc_id long, text string")
    got = {r["doc_id"]: r["component_id"] for r in sketch_dedup.report(docs).collect()}
    assert got == {0: 0, 1: 0, 2: 0} | {i: i for i in range(3, 9)}
    assert len(leaves) > 2 and set(leaves) == {1}
    # A small scratch table is broadcast without a job that counts it; of a large one the rows are counted.
    keys = sketch_dedup.materialise(spark.range(5).select(F.xxhash64("id").alias("key")), "keys")
    monkeypatch.setattr(type(keys), "count", lambda self: pytest.fail("a job"))
    assert "ResolvedHint" in sketch_dedup.few(keys)._jdf.queryExecution().analyzed().toString()
    monkeypatch.undo()
    monkeypatch.setattr(sketch_dedup, "BROADCAST_KEYS", 4)
    assert "ResolvedHint" not in sketch_dedup.few(keys)._jdf.queryExecution().analyzed().toString()


def test_first_guess_takes_all_training_rows(spark, monkeypatch):
    monkeypatch.setattr(hmm, "baum_welch", lambda docs, model: model)
    short = [(i, f"x{i % 7} y z") for i in range(1500)]
    odd = next(i for i in range(2000, 3000) if zlib.crc32(str(i).encode()) % 10)
    fitted = []
    for text in ("ab cd " * 40_000, "ab " * 40_000 + "cd " * 40_000):  # the same counts, in one long text
        docs = spark.createDataFrame([*short, (odd, text)], "doc_id long, text string")
        fitted.append(hmm.fit(docs)[0])
    one, two = fitted
    a, b = one.symbol[b"ab"], one.symbol[b"cd"]
    follows = lambda m: (m.emit[a] / m.emit[a].sum()) @ m.step @ m.emit[b]
    assert one.symbol == two.symbol and np.array_equal(one.share, two.share)
    assert follows(one) > 3 * follows(two)
    pairs, firsts = hmm.neighbours(docs, two)
    rows = [t.encode().split() + [b""] for i, t in [*short, (odd, text)] if zlib.crc32(str(i).encode()) % 10]
    kind = two.classes()
    names = {w: kind[k] for w, k in two.symbol.items()} | {b"": kind[hmm.END]}
    wanted = Counter((names[v], names[w]) for ws in rows for v, w in zip(ws, ws[1:], strict=False))
    assert {(i, j): pairs[i, j] for i, j in zip(*np.nonzero(pairs), strict=True)} == wanted and firsts.sum() == len(rows)


def test_classes_of_symbols():
    counts = [(f"w{k:04}".encode(), 1 + 5000 // (k + 1)) for k in range(3000)]
    kind = hmm.Model(counts, sum(c for _, c in counts) + 50, len(counts) + 1, 50).classes()
    assert list(kind[:2]) == [hmm.RARE, hmm.END] and len(set(kind[2 : 2 + hmm.OWN])) == hmm.OWN
    assert kind.max() == hmm.CLASSES - 1 and np.bincount(kind, minlength=hmm.CLASSES)[hmm.OWN + 2 :].min() > 0


def test_language_model_base_and_gain(spark, sf_dir, edge):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    texts = {r["doc_id"]: (r["text"] or "").encode().lower().split() + [b""] for r in docs.collect()}
    counts = Counter(w for i, ws in texts.items() if zlib.crc32(str(i).encode()) % 10 for w in ws)
    n, v = sum(counts.values()), len(counts)
    got = hmm.score(docs).collect()
    for r in got:
        ws = texts[r["doc_id"]]
        assert (r["n_tokens"], r["n_known"], r["train_tokens"]) == (len(ws), sum(w in counts for w in ws), n)
        assert abs(r["base_score"] - sum(log10((counts[w] + 0.1) / (n + 0.1 * (v + 1))) for w in ws)) < 1e-6 * len(ws)
    assert sum(r["score"] for r in got) > sum(r["base_score"] for r in got)
    assert hmm.score(edge).count() == edge.count()


def spelt_best(text, vocabulary, table):
    """The best path of a whole text, by brute force over its positions; no cuts."""
    if not text:
        return []
    marked = "▁" + text.replace(" ", "▁")
    cost, last = [0], [None]
    for e in range(1, len(marked) + 1):
        found = []
        for n in range(1, min(vocabulary.longest, e) + 1):
            piece = table.get(marked[e - n : e])
            if piece is not None or n == 1:
                found.append((cost[e - n] + (piece[1] if piece else pieces.BYTE_COST), -n, piece[0] if piece else None))
        best = min(found, key=lambda x: (x[0], x[1]))
        cost.append(best[0])
        last.append(best)
    out, at = [], len(marked)
    while at:
        _, n, i = last[at]
        out = ([i] if i is not None else [vocabulary.bytes[b] for b in marked[at + n : at].encode()]) + out
        at += n
    return out


ODD_TEXTS = [
    None, "", " ", "  ", "a  b   c ", " lead", "naïve 日本語 \U0001f600\n\tx", "▁", "a▁b", "\0 nul", "km².", "one.\nTwo, 3x4", "x" * 3000, "1" * 3000, "word " * 3000,
    "pneumonoultramicroscopicsilicovolcanoconiosis Rindfleischetikettierungsüberwachungsaufgabenübertragungsgesetz", "e\u0301te\u0301 x",
]


@pytest.mark.parametrize("known_bytes", [0, pieces.KNOWN_BYTES])
def test_pieces_equal_brute_force_and_round_trip(spark, sf_dir, none, known_bytes):
    vocabulary = pieces.Vocabulary()
    table = {p: (i, c) for p, i, c in vocabulary.pieces}
    some = [(r["doc_id"], r["text"]) for r in spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text").collect() if len(r["text"]) < 3000][:60]
    made = [(1000 + k, t) for k, t in enumerate(ODD_TEXTS)] + [(7, "again and again")] * 3 + [(None, "no id")] + some
    docs = spark.createDataFrame(made, "doc_id long, text string")
    for name in ("n_units", "ids", "slice", "rows", "own", "units", "edges", "_metadata", "__row", "a.b"):
        docs = docs.withColumn(name, F.lit("mine"))
    out = pieces.decode(pieces.encode(docs, known_bytes=known_bytes), ids="ids_2")
    assert out.columns == [*docs.columns, "n_units_2", "ids_2", "decoded"]
    got = out.collect()
    assert Counter((r["doc_id"], r["text"]) for r in got) == Counter(made) and all(r["ids"] == "mine" for r in got)
    for r in got:
        assert r["ids_2"] == spelt_best(r["text"], vocabulary, table), r["text"]
        assert r["decoded"] == (r["text"] or "").replace("▁", " ")
    assert pieces.encode(none).count() == 0 and pieces.report(none).count() == 0


def test_pieces_report_checks_the_round_trip(spark, sf_dir):
    got = pieces.report(spark.read.parquet(f"{sf_dir}/documents.parquet")).collect()
    assert len(got) == 200 and all(r["round_trip"] and r["n_pieces"] == len(r["ids"]) for r in got)


def test_pieces_cut_where_none_spans():
    vocabulary = pieces.Vocabulary()
    cutter = pieces.Cutter(vocabulary.pattern, vocabulary.by_space)
    assert vocabulary.by_space and all(len(cutter.find(p)) == 1 for p, _, _ in vocabulary.pieces)
    tokens = ["the", "a,", "de.\nÉéé", "x--y", "été", "12", "a1", "", "a,b,c", "…»", "don't", "\0▁raw", "²a", "a².", "\u0663x", "e\u0301.", "."]
    counts, word, distinct = cutter.words(pieces.pa.array(tokens))
    flat, at = [distinct[k].as_py() for k in word], 0
    for t, n in zip(tokens, counts, strict=True):
        assert flat[at : at + n] == ([t[1:]] if t[:1] == "\0" else cutter.find("▁" + t))
        at += n


def test_registers_are_mergeable_and_estimate(spark):
    rng = np.random.default_rng(2)
    sets = [rng.integers(0, 2**63, 400).astype(np.uint64) for _ in range(3)]
    a, b = np.concatenate(sets[:2]), np.concatenate(sets[1:])
    assert (sketch_dedup.registers(np.union1d(a, b)) == np.maximum(sketch_dedup.registers(a), sketch_dedup.registers(b))).all()
    estimate = sketch_dedup.joint_estimate(sketch_dedup.registers(a)[None], sketch_dedup.registers(b)[None], np.array([800.0]), np.array([800.0]))[0]
    assert abs(estimate - 1 / 3) < 0.12


def test_near_duplicates_equal_brute_force(spark, edge, none):
    rng = np.random.default_rng(4)
    word = lambda: "".join(rng.choice(list("abcdefgh"), 6))
    original = [word() for _ in range(200)]
    texts = [" ".join(original)]
    for _ in range(40):  # spokes of one hub, alike to it and hardly to each other
        w = list(original)
        for i in rng.choice(200, 4, replace=False):
            w[i] = word()
        texts.append(" ".join(w))
    texts += [texts[0].upper(), "  ".join(original), "", "one two", "one two", "ONE two", "three"] + [" ".join(original[:100] + [word() for _ in range(100)]) for _ in range(20)]
    df = spark.createDataFrame([(k, t) for k, t in enumerate(texts)], "doc_id long, text string")
    sets = []
    for t in texts:
        w = t.encode().lower().split()
        sets.append({tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set())
    root = list(range(len(texts)))
    for _ in range(len(texts)):
        for i, a in enumerate(sets):
            for j in range(i):
                if a and sets[j] and 100 * len(a & sets[j]) >= 75 * len(a | sets[j]):
                    root[i] = root[j] = min(root[i], root[j])
        if all(root[root[i]] == root[i] for i in range(len(texts))):
            break
    got = {r["doc_id"]: (r["component_id"], r["n_shingles"]) for r in sketch_dedup.report(df).collect()}
    assert got == {k: (root[k], len(sets[k])) for k in range(len(texts))}
    assert sketch_dedup.report(edge).count() == edge.count() and sketch_dedup.report(none).count() == 0


def test_near_duplicates_in_a_crowd(spark):
    """4000 texts share a passage (similarity 98/142); pairs of them (104/136) are linked with each other and with nothing else."""
    passage = [f"p{k}" for k in range(102)]
    own = lambda k, n: [f"w{k}x{j}" for j in range(n)]
    texts = [" ".join(passage + own(k, 22)) for k in range(3800)] + [" ".join(passage + own(4000 + k // 2, 6) + own(k, 16)) for k in range(3800, 4000)]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r["doc_id"]: r["component_id"] for r in sketch_dedup.report(df).collect()}
    assert got == {k: k if k < 3800 else k - k % 2 for k in range(4000)}


def test_near_duplicates_of_one_shingle(spark):
    texts = ["spam " * 6, "spam " * 7, "Spam " * 500, "spam " * 5, "spam " * 4, "eggs " * 9, "eggs " * 5, "spam " * 5 + "eggs"]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r["doc_id"]: (r["component_id"], r["n_shingles"], r["kept"]) for r in sketch_dedup.report(df).collect()}
    assert got == {0: (0, 1, True), 1: (0, 1, False), 2: (0, 1, False), 3: (0, 1, False), 4: (4, 1, True), 5: (5, 1, True), 6: (5, 1, False), 7: (7, 2, True)}


@pytest.mark.parametrize("one_task", [0, 1000])
def test_components_of_chains_and_stars(spark, one_task):
    links = [(k, k + 1) for k in range(60)] + [(100, k) for k in range(200, 260)] + [(500, 400)]
    got = {r["node"]: r["root"] for r in components.components(spark.createDataFrame(links, "a long, b long"), one_task).collect()}
    assert all(got[k] == 0 for k in range(61)) and all(got[k] == 100 for k in (100, *range(200, 260))) and got[500] == got[400] == 400
    assert components.components(spark.createDataFrame([], "a long, b long"), one_task).count() == 0


def test_exact_dedup_edges(edge, none):
    got = exact_dedup.report(edge).collect()
    assert len(got) == edge.count() and exact_dedup.report(none).count() == 0
    kept = [r for r in got if r["kept"]]
    assert len(kept) == len({r["text_sha256"] for r in got}) == exact_dedup.deduplicate(edge).count()
    by = {r["doc_id"]: r for r in got if r["doc_id"] is not None}
    assert (by[4]["keep_id"], by[7]["keep_id"], by[1]["keep_id"]) == (5, 8, 2) and by[50]["group_size"] == 3
    assert by[1]["text_sha256"] == sha256(b"").hexdigest()


def test_exact_dedup_tells_texts_of_one_digest_apart(spark):
    texts = ["aa", "AA", "ab", "ba", "ba", None, "", "b"]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    found = exact_dedup.resolve(df, lambda t: F.substring(t, 1, 1))[1]
    got = {r["doc_id"]: (r["keep_id"], r["group_size"], r["kept"]) for r in found.collect()}
    assert got == {0: (1, 2, False), 1: (1, 2, True), 2: (2, 1, True), 3: (4, 2, False), 4: (4, 2, True), 5: (6, 2, False), 6: (6, 2, True), 7: (7, 1, True)}


def test_near_duplicates_of_repeated_ids(spark):
    """Rows with one id and different texts are told apart; of a group without ids one row stays."""
    a, b = " ".join(f"a{k}" for k in range(60)), " ".join(f"b{k}" for k in range(60))
    df = spark.createDataFrame([(3, a), (5, a), (5, b), (None, "x y z u v w"), (None, "x  y z u v w"), (7, b)], "doc_id long, text string")
    assert sorted(map(repr, sketch_dedup.deduplicate(df).select("doc_id", F.substring("text", 1, 2)).collect())) == sorted(map(repr, spark.createDataFrame([(3, "a0"), (5, "b0"), (None, "x ")], df.schema).select("doc_id", F.col("text").alias("substring(text, 1, 2)")).collect()))


def test_pipeline_equals_brute_force(spark, sf_dir, tmp_path):
    """Every stage on all that the one before kept: likelihoods are tested by themselves, the rest is held against other engines."""
    import corpus_pipeline

    docs, marks = spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/labels.parquet")
    left = [tuple(r) for r in toxicity.score(docs, marks).where("predicted = 0").select(*docs.columns).collect()]

    def answer(rows, sql, name):
        path = str(tmp_path / name)
        spark.createDataFrame(rows, docs.schema).coalesce(1).write.parquet(path)
        c = duckdb.connect()
        c.sql(f"CREATE VIEW documents AS SELECT * FROM '{path}/*.parquet'")
        got = c.sql(sql)
        return [dict(zip(got.columns, r, strict=True)) for r in got.fetchall()]

    for name, sql in (("exact", exact_dedup.ORACLE), ("near", sketch_dedup.ORACLE)):
        kept = {r["doc_id"] for r in answer(left, sql, name) if r["kept"]}
        left = [r for r in left if r[0] in kept]
    times = {r["doc_id"]: r["taken"] // r["size"] for r in answer(left, mixing.ORACLE, "mix") if r["taken"]}
    final = corpus_pipeline.run(spark, sf_dir)
    assert final.columns == ["doc_id", "source", "lang", "n_units", "n_pieces", "ids"]
    got = final.collect()
    assert Counter(r["doc_id"] for r in got) == Counter(times) and len(got) > 100
    vocabulary = pieces.Vocabulary()
    table, texts = {p: (i, c) for p, i, c in vocabulary.pieces}, {r[0]: r[1] for r in left}
    for r in got:
        assert r["n_pieces"] == len(r["ids"])
        if len(texts[r["doc_id"]]) < 2000:
            assert r["ids"] == spelt_best(texts[r["doc_id"]], vocabulary, table)


def test_pipeline_stages_take_extra_columns(spark, sf_dir):
    import corpus_pipeline

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").limit(60)
    for name in ("ids", "n_units", "score", "predicted", "target", "size", "digest", "rid", "file", "row"):
        docs = docs.withColumn(name, F.lit("mine"))
    docs = spark.createDataFrame(docs.collect(), docs.schema)
    for name, stage in corpus_pipeline.STAGES:
        made = stage(spark, docs, sf_dir)
        assert made.columns == (docs.columns if name != "sentencepiece" else ["doc_id", "source", "lang", "n_units", "n_pieces", "ids"])
        rows = made.collect()
        assert rows and (name == "sentencepiece" or all(r["ids"] == "mine" for r in rows))
        assert name != "sentencepiece" or all(r["n_pieces"] == len(r["ids"]) for r in rows)
    empty = docs.limit(0)
    assert all(stage(spark, empty, sf_dir).count() == 0 for _, stage in corpus_pipeline.STAGES)

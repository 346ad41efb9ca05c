"""Line-first cleaning.

Every line of a document is judged by punctuation, navigation and boilerplate rules; failing lines are removed and a
document that loses too much of its text is rejected. All work is inside one row, so there is no shuffle at all.

Defined results: a null text is an empty one; an empty text has no lines, keeps nothing and is rejected; repeated rows
are judged alike; an empty table gives an empty table; other columns, whatever their names, are ignored by ``measure``
and carried by ``clean``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import SPACE, whole_text, words

#: Characters counted as symbols by the base rule.
SYMBOLS = "#*$%&|<>"
#: Phrases of page furniture.
BOILERPLATE = (
    "all rights reserved", "terms of use", "terms of service", "privacy policy", "cookie policy", "uses cookies",
    "accept cookies", "enable javascript", "lorem ipsum", "click here", "read more", "sign in", "log in", "sign up",
    "subscribe to our newsletter", "powered by", "skip to content", "back to top", "share this",
    "alle rechte vorbehalten", "datenschutzerklärung", "nutzungsbedingungen", "hier klicken", "weiterlesen", "zum inhalt springen", "nach oben",
    "tous droits réservés", "politique de confidentialité", "mentions légales", "cliquez ici", "lire la suite", "aller au contenu",
    "todos los derechos reservados", "política de privacidad", "aviso legal", "haga clic aquí", "leer más", "ir al contenido",
)
#: What ends a sentence, and the quotes and brackets that may follow.
SENTENCE_END, CLOSERS = ".!?:;…。！？", "\"'”’»)]"
#: A line with three of these between short items is a menu or a table row.
SEPARATORS = "|»•·›"
MENU_START = "^(home|menu|next|previous|login|search|contact|startseite|weiter|suche|kontakt|accueil|suivant|recherche|inicio|siguiente|anterior|buscar|contacto)\\b.{0,12}$"


def count_of(text: Column, characters: str) -> Column:
    return F.length(text) - F.length(F.translate(text, characters, ""))


def _judged(docs: DataFrame, text: Column) -> DataFrame:
    """``docs`` with __lines (lines that have a word) and __good (those that pass every rule)."""
    marks = "[^" + SYMBOLS.replace("|", "") + "{}~^=_!" + SEPARATORS + "]+"
    a = docs.withColumn("__lines", F.filter(F.split(text, "\n"), lambda x: F.btrim(x, F.lit(SPACE)) != ""))
    # The marks of a line, all that the counting rules look at, are cut out once; most lines have none.
    b = a.withColumn("__bare", F.transform("__lines", lambda x: F.btrim(x, F.lit(SPACE))))
    c = b.withColumn("__marks", F.transform("__bare", lambda x: F.regexp_replace(x, marks, ""))).withColumn("__low", F.transform("__bare", F.lower))

    def good(line: Column, i: Column) -> Column:
        bare, mark = F.get(F.col("__bare"), i), F.get(F.col("__marks"), i)
        n_words = F.regexp_count(bare, F.lit("[^ \\t-\\r]+"))
        ends = F.right(F.rtrim(bare, F.lit(CLOSERS)), F.lit(1)).isin(list(SENTENCE_END))
        plain = (mark == "") | ((10 * count_of(mark, SYMBOLS + "{}~^=_") <= 3 * n_words) & (4 * count_of(mark, "!") <= 1 + n_words) & (count_of(mark, SEPARATORS) < 3))
        low = F.get(F.col("__low"), i)
        furniture = F.lit(False)
        for phrase in BOILERPLATE:
            furniture |= F.contains(low, F.lit(phrase))
        # Words are counted only where a phrase was found.
        return ends & plain & ~low.rlike(MENU_START) & ~(furniture & (n_words <= 40))

    return c.withColumn("__good", F.filter("__lines", good))


def clean(docs: DataFrame, text: str = "text", least_kept_percent: int = 60, suffix: str = "") -> DataFrame:
    """``docs`` with cleaned_text, n_lines, n_good_lines and line_kept added (names take ``suffix``)."""
    return _judged(docs, whole_text(text)).select(*[docs[c] for c in docs.columns], *_verdict(least_kept_percent, suffix))


def _verdict(least_kept_percent: int, suffix: str) -> list[Column]:
    weight = lambda c: F.length(F.array_join(c, ""))
    enough = 100 * weight("__good").cast("long") >= least_kept_percent * weight("__lines").cast("long")
    return [
        F.array_join("__good", "\n").alias(f"cleaned_text{suffix}"),
        F.size("__lines").cast("long").alias(f"n_lines{suffix}"),
        F.size("__good").cast("long").alias(f"n_good_lines{suffix}"),
        (enough & (F.size("__good") > 0)).alias(f"line_kept{suffix}"),
    ]


def measure(docs: DataFrame) -> DataFrame:
    """doc_id with the counted base measures, line verdicts and ``kept``."""
    a = _judged(docs.select("doc_id", whole_text().alias("text")), F.col("text")).withColumn("w", words(F.col("text")))
    # Windows of three words as 64-bit digests; sorting them with their places brings repeats together.
    b = a.withColumn("h", F.expr("CASE WHEN size(w) >= 3 THEN transform(sequence(0, size(w) - 3), i -> xxhash64(w[i], w[i + 1], w[i + 2])) ELSE array() END"))
    c = b.withColumn("s", F.expr("CASE WHEN size(array_distinct(h)) < size(h) THEN array_sort(transform(h, (x, i) -> struct(x AS h, i AS i))) ELSE array() END"))
    d = c.withColumn("r", F.expr("filter(transform(s, (x, j) -> CASE WHEN (j > 0 AND s[greatest(j - 1, 0)].h = x.h) OR (j < size(s) - 1 AND s[least(j + 1, size(s) - 1)].h = x.h) THEN x.i END), x -> x IS NOT NULL)"))
    e = d.select(
        "doc_id",
        F.size("w").cast("long").alias("n_words"),
        F.length(F.array_join("w", "")).cast("long").alias("word_chars"),
        F.length(F.regexp_replace("text", f"[^{SYMBOLS}]+", "")).cast("long").alias("n_symbols"),
        (F.size("__lines") - F.size(F.array_distinct("__lines"))).cast("long").alias("n_dup_lines"),
        F.expr("size(array_distinct(flatten(transform(r, i -> array(i, i + 1, i + 2)))))").cast("long").alias("n_repeat_words"),
        *_verdict(60, "")[1:],
    )
    failed = (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    return e.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", failed.alias("base_failed"), (~failed & F.col("line_kept")).alias("kept"), "n_lines", "n_good_lines")


_WS = "chr(32)||chr(9)||chr(10)||chr(11)||chr(12)||chr(13)"
ORACLE = f"""
WITH t AS (SELECT row_number() OVER () AS rid, doc_id, coalesce(text, '') AS text FROM documents),
w AS (SELECT rid, doc_id, text, regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+') AS w,
        list_filter(string_split(text, chr(10)), lambda x: trim(x, {_WS}) <> '') AS ls FROM t),
g AS (SELECT rid, unnest(range(1, len(w) - 1)) AS i, w FROM w WHERE len(w) >= 3),
g2 AS (SELECT rid, i, count(*) OVER (PARTITION BY rid, w[i], w[i + 1], w[i + 2]) AS n FROM g),
cov AS (SELECT DISTINCT rid, i + o AS p FROM g2, (VALUES (0), (1), (2)) v(o) WHERE n > 1),
rep AS (SELECT rid, count(*) AS n FROM cov GROUP BY rid),
ln AS (SELECT rid, unnest(ls) AS raw FROM w),
lb AS (SELECT rid, raw, trim(raw, {_WS}) AS b FROM ln),
lc AS (SELECT rid, raw, b, len(regexp_extract_all(b, '[^\\x20\\x09-\\x0D]+')) AS nw FROM lb),
lg AS (SELECT rid, length(raw) AS n,
        regexp_matches(b, '[.!?:;…。！？]["''”’»)\\]]*$')
        AND 10 * len(regexp_extract_all(b, '[#*$%&|<>{{}}~^=_]')) <= 3 * nw
        AND 4 * len(regexp_extract_all(b, '!')) <= 1 + nw
        AND len(regexp_extract_all(b, '[|»•·›]')) < 3
        AND NOT regexp_matches(lower(b), '{MENU_START}')
        AND NOT (regexp_matches(lower(b), '{"|".join(BOILERPLATE)}') AND nw <= 40) AS good FROM lc),
la AS (SELECT rid, count(*) AS n_lines, count(*) FILTER (good) AS n_good, sum(n) AS total, coalesce(sum(n) FILTER (good), 0) AS kept FROM lg GROUP BY rid),
m AS (SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(length(array_to_string(w, '')) AS BIGINT) AS word_chars,
        CAST(len(regexp_extract_all(text, '[#*$%&|<>]')) AS BIGINT) AS n_symbols, CAST(len(ls) - len(list_distinct(ls)) AS BIGINT) AS n_dup_lines,
        CAST(coalesce(rep.n, 0) AS BIGINT) AS n_repeat_words, CAST(coalesce(n_lines, 0) AS BIGINT) AS n_lines, CAST(coalesce(n_good, 0) AS BIGINT) AS n_good_lines,
        coalesce(100 * kept >= 60 * total AND n_good > 0, false) AS line_kept
      FROM w LEFT JOIN rep USING (rid) LEFT JOIN la USING (rid))
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words,
       n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed,
       NOT (n_words < 50 OR 100 * n_repeat_words > 50 * n_words) AND line_kept AS kept, n_lines, n_good_lines FROM m
"""

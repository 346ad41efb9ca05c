"""License scan with ordered signature rules.

Texts are lower-cased (A-Z) and reduced to words with one space between them. A cheap gate and each rule's keyword decide
which of some hundreds of signatures (names of licenses in several forms, and wording of the licenses themselves) run at all; every match is an interval, and an interval that lies inside another of
higher priority (or of the same priority and longer, or the same and listed earlier) is suppressed. Work stays inside one row.

Defined results: a null or empty text has no words, no labels and score 0; repeated rows score alike; ties between equal
intervals go to the rule listed first; an empty table gives an empty table; extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import SUM_BLOCK, ascii_lower, fresh, whole_text

WORD = "[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+"
BETWEEN = "[\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+"
#: Phrases that the base counts, and their labels.
BASE = (("gnu general public license", "gpl"), ("apache license", "apache"), ("cc by", "cc-by"), ("mit license", "mit"))
#: Families of signatures: label | words of the name | keyword that every match contains. Names without a word in common have
#: a line each.
FAMILIES = """
gpl-1.0|(?:gnu )?gpl(?: version)? v?1(?: 0)?|gpl
gpl-1.0|(?:gnu )?general public licen[sc]e(?: version)? v?1(?: 0)?|general public
gpl-2.0|(?:gnu )?gpl(?: version)? v?2(?: 0)?|gpl
gpl-2.0|(?:gnu )?general public licen[sc]e(?: version)? v?2(?: 0)?|general public
gpl-3.0|(?:gnu )?gpl(?: version)? v?3(?: 0)?|gpl
gpl-3.0|(?:gnu )?general public licen[sc]e(?: version)? v?3(?: 0)?|general public
gpl-any|gnu (?:gpl|general public licen[sc]e)|gnu
gplv2|gpl ?v?2(?: 0)?|gpl
gplv3|gpl ?v?3(?: 0)?|gpl
lgpl-2.1|(?:gnu )?lgpl(?: version)? v?2 1|lgpl
lgpl-2.1|(?:gnu )?lesser general public licen[sc]e(?: version)? v?2 1|lesser
lgpl-3.0|(?:gnu )?lgpl(?: version)? v?3(?: 0)?|lgpl
lgpl-3.0|(?:gnu )?lesser general public licen[sc]e(?: version)? v?3(?: 0)?|lesser
lgpl-any|(?:gnu )?lesser general public licen[sc]e|lesser
agpl-3.0|(?:gnu )?agpl(?: version)? v?3(?: 0)?|agpl
agpl-3.0|(?:gnu )?affero general public licen[sc]e(?: version)? v?3(?: 0)?|affero
agpl-any|(?:gnu )?affero general public licen[sc]e|affero
gfdl-1.3|(?:gnu )?free documentation licen[sc]e(?: version)? 1 3|free documentation
gfdl-any|(?:gnu )?free documentation licen[sc]e|free documentation
apache-1.1|apache (?:software )?licen[sc]e(?: version)? 1 1|apache
apache-2.0|apache (?:software )?licen[sc]e(?: version)? v?2(?: 0)?|apache
apache-any|apache (?:software )?licen[sc]e|apache
mit-expat|(?:the )?(?:expat|mit) licen[sc]e|t licen
mit-0|mit no attribution|no attribution
x11|x11 licen[sc]e|x11
bsd-2-clause|(?:2 clause bsd|bsd 2 clause|simplified bsd)(?: licen[sc]e)?|bsd
bsd-3-clause|(?:3 clause bsd|bsd 3 clause|new bsd|modified bsd)(?: licen[sc]e)?|bsd
bsd-4-clause|(?:4 clause bsd|bsd 4 clause|original bsd)(?: licen[sc]e)?|bsd
bsd-any|bsd(?: style)? licen[sc]e|bsd
isc|isc licen[sc]e|isc
mpl-1.1|mozilla public licen[sc]e(?: version)? v?1 1|mozilla
mpl-2.0|mozilla public licen[sc]e(?: version)? v?2(?: 0)?|mozilla
mpl-any|mozilla public licen[sc]e|mozilla
epl-1.0|eclipse public licen[sc]e(?: version)? v?1(?: 0)?|eclipse
epl-2.0|eclipse public licen[sc]e(?: version)? v?2(?: 0)?|eclipse
cddl-1.0|common development and distribution licen[sc]e(?: version)?(?: 1 0)?|common development
cpl-1.0|common public licen[sc]e(?: version)?(?: 1 0)?|common public
eupl-1.1|european union public licen[sc]e(?: version)? 1 1|european union
eupl-1.2|european union public licen[sc]e(?: version)? 1 2|european union
artistic-1.0|artistic licen[sc]e(?: version)? 1(?: 0)?|artistic
artistic-2.0|artistic licen[sc]e(?: version)? 2(?: 0)?|artistic
bsl-1.0|boost software licen[sc]e(?: version)?(?: 1 0)?|boost
zlib|zlib(?: libpng)? licen[sc]e|zlib
unlicense|(?:the )?unlicen[sc]e|unlicen
wtfpl|do what the fuck you want to public licen[sc]e|public
psf-2.0|python software foundation licen[sc]e(?: version)?(?: 2)?|python
postgresql|postgresql licen[sc]e|postgresql
ofl-1.1|(?:sil )?open font licen[sc]e(?: version)?(?: 1 1)?|open font
odbl-1.0|open (?:data commons )?(?:open )?database licen[sc]e|database
odc-by-1.0|open data commons attribution licen[sc]e|attribution
ms-pl|microsoft public licen[sc]e|microsoft
ms-rl|microsoft reciprocal licen[sc]e|microsoft
ncsa|university of illinois ncsa open source licen[sc]e|illinois
osl-3.0|open software licen[sc]e(?: version)? 3(?: 0)?|open software
afl-3.0|academic free licen[sc]e(?: version)? 3(?: 0)?|academic
sspl-1.0|server side public licen[sc]e|server side
busl-1.1|business source licen[sc]e(?: version)?(?: 1 1)?|business
elastic-2.0|elastic licen[sc]e(?: version)?(?: 2 0)?|elastic
cc0-1.0|cc ?0(?: 1 0)?|cc
cc0-1.0|creative commons zero(?: 1 0)?|commons zero
cc-by-4.0|(?:cc|creative commons) (?:by|attribution)(?: international)? 4 0|4 0
cc-by-3.0|(?:cc|creative commons) (?:by|attribution)(?: unported)? 3 0|3 0
cc-by-sa-4.0|(?:cc|creative commons) (?:by sa|attribution share ?alike)(?: international)? 4 0|4 0
cc-by-sa-3.0|(?:cc|creative commons) (?:by sa|attribution share ?alike)(?: unported)? 3 0|3 0
cc-by-nc-4.0|(?:cc|creative commons) (?:by nc|attribution non ?commercial)(?: international)? 4 0|4 0
cc-by-nc-3.0|(?:cc|creative commons) (?:by nc|attribution non ?commercial)(?: unported)? 3 0|3 0
cc-by-nd-4.0|(?:cc|creative commons) (?:by nd|attribution no ?derivatives)(?: international)? 4 0|4 0
cc-by-nc-sa-4.0|(?:cc|creative commons) (?:by nc sa|attribution non ?commercial share ?alike)(?: international)? 4 0|4 0
cc-by-nc-nd-4.0|(?:cc|creative commons) (?:by nc nd|attribution non ?commercial no ?derivatives)(?: international)? 4 0|4 0
cc-by-sa|(?:cc|creative commons) by sa|by sa
cc-by-sa|(?:cc|creative commons) attribution share ?alike|share
cc-by-nc|(?:cc|creative commons) by nc|by nc
cc-by-nc|(?:cc|creative commons) attribution non ?commercial|commercial
public-domain|public domain|public domain
""".strip().splitlines()
#: Wording of licenses themselves: label | words | keyword that every match contains.
WORDING = """
mit-expat|permission is hereby granted free of charge to any person obtaining a copy of this software|permission is hereby
mit-expat|the software is provided as is without warranty of any kind express or implied|warranty of any kind
bsl-1.0|permission is hereby granted free of charge to any person or organi[sz]ation obtaining a copy|permission is hereby
bsd-any|redistribution and use in source and binary forms with or without modification|redistribution and use
bsd-3-clause|neither the name of (?:the )?(?:copyright holder|author|company|organi[sz]ation) nor the names of (?:its )?contributors|nor the names
bsd-4-clause|all advertising materials mentioning features or use of this software must display|advertising materials
isc|permission to use copy modify and(?: or)? distribute this software for any purpose with or without fee|permission to use
postgresql|permission to use copy modify and distribute this software and its documentation for any purpose without fee|permission to use
zlib|in no event will the authors be held liable for any damages arising from the use of this software|held liable
apache-2.0|you may not use this file except in compliance with the licen[sc]e|in compliance with the licen
apache-2.0|unless required by applicable law or agreed to in writing software distributed under the licen[sc]e|agreed to in writing
gpl-any|this program is free software you can redistribute it and or modify it|is free software
lgpl-any|this library is free software you can redistribute it and or modify it|is free software
gpl-2.0|either version 2 of the licen[sc]e or at your option any later version|at your option
gpl-3.0|either version 3 of the licen[sc]e or at your option any later version|at your option
mpl-2.0|this source code form is subject to the terms of the mozilla public licen[sc]e|source code form
epl-any|accompanying materials are made available under the terms of the eclipse public licen[sc]e|accompanying materials
unlicense|this is free and unencumbered software released into the public domain|unencumbered
cc0-1.0|dedicated all copyright and related and neighbou?ring rights|copyright and related
cc-by|this work is licen[sc]ed under (?:a |the )?creative commons attribution|creative commons
ofl-1.1|this font software is licen[sc]ed under the sil open font licen[sc]e|font software
wtfpl|you just do what the fuck you want to|you just do
public-domain|(?:dedicated|released|placed) (?:in|into|to) the public domain|public domain
proprietary|unauthori[sz]ed (?:copying|reproduction|distribution) of this (?:file|software|work|document)|unauthori
""".strip().splitlines()
#: How a family is named in a text: form, what goes before and after the name, priority, confidence in hundredths.
FORMS = (
    ("tag", " spdx licen[sc]e identifier ", "", 90, 100),
    ("grant", " (?:licen[sc]ed|released|distributed|available|published|provided|redistributed) (?:[a-z]+ )?under (?:the )?(?:terms of )?(?:the )?(?:[a-z]+ )?", "", 80, 95),
    ("terms", " (?:terms|conditions|provisions|copy) of (?:the )?", "", 70, 90),
    ("name", " ", "", 50, 75),
)
#: What every match contains, in the reduced text and in the text as it is.
GATE = "permission (?:is hereby|to use)|warranty of any|redistribution and|nor the names|advertising materials|held liable|agreed to in writing|is free software|source code form|unencumbered|copyright and related|you just do|unauthori|licen[sc]|spdx|gnu | [al]?gpl|creative ?commons|public domain| cc ?0| cc | bsd|mozilla|no attribution"
RAW_GATE = f"permission|warranty|redistribution|names|advertising|liable|agreed|software|source|unencumbered|copyright|fuck|unauthori|licen[sc]|spdx|gnu|gpl|commons|public{BETWEEN}domain|cc|bsd|mozilla|no{BETWEEN}attribution"


def rules() -> list[tuple[int, str, int, int, str, str]]:
    """(order, label, priority, confidence, keyword, signature), in the order that settles ties."""
    made = []
    for form, before, after, priority, confidence in FORMS:
        for family in FAMILIES:
            label, name, keyword = family.split("|", 1)[0], family[family.index("|") + 1 : family.rindex("|")], family.rsplit("|", 1)[1]
            made.append((len(made), label, priority, confidence, keyword, f"{before}(?:{name}){after}"))
    for line in WORDING:
        label, name, keyword = line.split("|", 1)[0], line[line.index("|") + 1 : line.rindex("|")], line.rsplit("|", 1)[1]
        made.append((len(made), label, 85, 97, keyword, f" (?:{name})"))
    return made


def _rule_literals() -> Column:
    one = lambda r: F.struct(F.lit(r[0]).alias("ord"), F.lit(r[1]).alias("label"), F.lit(r[2]).alias("prio"), F.lit(r[3]).alias("conf"), F.lit(r[4]).alias("kw"), F.lit(r[5]).alias("re"))
    return F.array(*[one(r) for r in rules()])


def scan(docs: DataFrame, text: str = "text") -> DataFrame:
    """The columns of ``docs`` without ``text``, then base counts, detections (array of label, start, end, conf) and labels."""
    others = [c for c in docs.columns if c != text]
    a = docs.withColumn("__low", ascii_lower(whole_text(text)))
    phrase = lambda p: " AND ".join(f"get(__w, i + {k}) = '{w}'" for k, w in enumerate(p.split()))
    b = a.withColumn("__norm", F.when(F.col("__low").rlike(RAW_GATE), F.concat(F.lit(" "), F.btrim(F.regexp_replace("__low", BETWEEN, " ")), F.lit(" "))).otherwise(""))
    b = b.withColumn("__n", F.regexp_count("__low", F.lit(WORD)).cast("long"))
    c = b.withColumn("__w", F.when(F.col("__norm").rlike(" (gnu general public license|apache license|cc by|mit license) "), F.split(F.btrim("__norm"), " ")).otherwise(F.array().cast("array<string>")))
    c = c.withColumn("__at", F.expr("CASE WHEN size(__w) > 0 THEN filter(sequence(0, size(__w) - 1), i -> " + " OR ".join(f"({phrase(p)})" for p, _ in BASE) + ") ELSE array() END"))
    found = F.transform(
        F.filter(_rule_literals(), lambda r: F.contains(F.col("__norm"), r["kw"])),
        lambda r: F.struct(r["ord"].alias("ord"), r["label"].alias("label"), r["prio"].alias("prio"), r["conf"].alias("conf"), F.call_function("split", F.col("__norm"), r["re"], F.lit(-1)).alias("p"), F.call_function("regexp_extract_all", F.col("__norm"), r["re"], F.lit(0)).alias("m")),
    )
    empty = "CAST(array() AS array<struct<ord:int,label:string,prio:int,conf:int,p:array<string>,m:array<string>>>)"
    d = c.withColumn("__hit", F.when(F.col("__norm").rlike(GATE), F.filter(found, lambda r: F.size(r["m"]) > 0)).otherwise(F.expr(empty)))
    # Starts by sums of blocks, level by level, so that a text with very many matches costs no more a match. Every level is used
    # twice, so that the optimizer does not put its work inside the next one.
    block = f"CAST(i div {SUM_BLOCK} AS INT)"
    d = d.withColumn("__l", F.expr("transform(__hit, r -> transform(r.m, (m, i) -> length(r.p[i]) + length(m)))"))
    d = d.withColumn("__s", F.expr(f"transform(__l, l -> transform(sequence(0, CAST((size(l) - 1) div {SUM_BLOCK} AS INT)), b -> aggregate(slice(l, b * {SUM_BLOCK} + 1, {SUM_BLOCK}), 0, (a, x) -> a + x)))"))
    d = d.withColumn("__b", F.expr("transform(__s, s -> transform(s, (x, b) -> aggregate(slice(s, 1, b), 0, (a, y) -> a + y)))"))
    before = f"CASE WHEN size(__b) = 0 THEN 0 ELSE __b[k][{block}] + aggregate(slice(__l[k], {block} * {SUM_BLOCK} + 1, i % {SUM_BLOCK}), 0, (a, y) -> a + y) + length(r.p[i]) END"
    e = d.withColumn(
        "__det",
        F.expr(f"""sort_array(flatten(transform(__hit, (r, k) -> transform(transform(r.m, (m, i) -> {before}),
            (s, i) -> named_struct('s', s, 'e', s + length(r.m[i]), 'ord', r.ord, 'label', r.label, 'prio', r.prio, 'conf', r.conf)))))"""),
    )
    # What can hold a detection begins at most the longest one's length before it: of many, only those are looked at.
    beaten = "o.s <= d.s AND o.e >= d.e AND (o.prio > d.prio OR (o.prio = d.prio AND (o.e - o.s > d.e - d.s OR (o.s = d.s AND o.e = d.e AND o.ord < d.ord))))"

    def place(bound: str) -> str:
        """How many detections begin before ``bound``, by halving."""
        mid = "CAST((a.lo + a.hi) div 2 AS INT)"
        return f"""aggregate(sequence(1, 31), named_struct('lo', 0, 'hi', size(__det)), (a, _) -> CASE WHEN a.lo >= a.hi THEN a WHEN __det[{mid}].s < {bound}
            THEN named_struct('lo', {mid} + 1, 'hi', a.hi) ELSE named_struct('lo', a.lo, 'hi', {mid}) END, a -> a.lo)"""

    e = e.withColumn("__most", F.expr("array_max(transform(__det, x -> x.e - x.s))"))
    near = f"transform(array(named_struct('from', {place('d.s - __most')}, 'to', {place('d.s + 1')})), r -> exists(slice(__det, r.from + 1, r.to - r.from), o -> {beaten}))[0]"
    f = e.withColumn("__det", F.expr(f"CASE WHEN size(__det) <= 48 OR __most IS NULL THEN filter(__det, d -> NOT exists(__det, o -> {beaten})) ELSE filter(__det, d -> NOT {near}) END"))
    base = F.array_compact(F.array(*[F.when(F.contains(F.col("__norm"), F.lit(f" {p} ")), F.lit(label)) for p, label in BASE]))
    g = f.withColumn("__base", base)
    own = F.transform("__det", lambda d: d["label"])
    return g.select(
        *others,
        F.col("__n").alias("n_words"),
        F.size("__at").cast("long").alias("n_base"),
        F.array_min("__at").cast("long").alias("first_word"),
        F.array_max("__at").cast("long").alias("last_word"),
        F.array_join(F.array_sort(F.array_distinct("__base")), ",").alias("base_labels"),
        F.array_join(F.array_sort(F.array_distinct(F.concat("__base", own))), ",").alias("labels"),
        (F.coalesce(F.array_max(F.concat(F.transform("__det", lambda d: d["conf"]), F.transform("__base", lambda _: F.lit(75)))), F.lit(0)) / 100.0).cast("double").alias("score"),
        F.col("__det").alias("detections"),
    )


def report(docs: DataFrame) -> DataFrame:
    return scan(docs.select("doc_id", "text")).drop("detections")


def _sql(s: str) -> str:
    return "'" + s.replace("'", "''") + "'"


ORACLE = f"""
WITH t AS (SELECT row_number() OVER () AS rid, doc_id, translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS low FROM documents),
w AS (SELECT rid, doc_id, regexp_extract_all(low, '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+') AS w FROM t),
n AS (SELECT rid, doc_id, w, ' ' || array_to_string(w, ' ') || ' ' AS norm FROM w),
pos AS (SELECT rid, w, unnest(range(1, len(w) + 1)) AS i FROM n),
pl AS (SELECT rid, i - 1 AS i, CASE WHEN w[i] = 'gnu' AND w[i+1] = 'general' AND w[i+2] = 'public' AND w[i+3] = 'license' THEN 'gpl'
        WHEN w[i] = 'apache' AND w[i+1] = 'license' THEN 'apache' WHEN w[i] = 'cc' AND w[i+1] = 'by' THEN 'cc-by' WHEN w[i] = 'mit' AND w[i+1] = 'license' THEN 'mit' END AS label FROM pos),
b AS (SELECT rid, count(*) AS n_base, min(i) AS first_word, max(i) AS last_word, list_sort(list(DISTINCT label)) AS bl FROM pl WHERE label IS NOT NULL GROUP BY rid),
rules(ord, label, prio, conf, kw, re) AS (VALUES {", ".join(f"({r[0]}, {_sql(r[1])}, {r[2]}, {r[3]}, {_sql(r[4])}, {_sql(r[5])})" for r in rules())}),
hit AS (SELECT rid, ord, label, prio, conf, string_split_regex(norm, re) AS p, regexp_extract_all(norm, re) AS m FROM n JOIN rules ON contains(norm, kw) WHERE regexp_matches(norm, '{GATE}')),
hm AS (SELECT rid, ord, label, prio, conf, p, m, unnest(range(1, len(m) + 1)) AS i FROM hit WHERE len(m) > 0),
det AS (SELECT rid, ord, label, prio, conf, list_sum(list_transform(p[1:i], lambda x: length(x))) + coalesce(list_sum(list_transform(m[1:i-1], lambda x: length(x))), 0) AS s, length(m[i]) AS l FROM hm),
kept AS (SELECT d.* FROM det d WHERE NOT EXISTS (SELECT 1 FROM det o WHERE o.rid = d.rid AND o.s <= d.s AND o.s + o.l >= d.s + d.l
        AND (o.prio > d.prio OR (o.prio = d.prio AND (o.l > d.l OR (o.s = d.s AND o.l = d.l AND o.ord < d.ord)))))),
k AS (SELECT rid, list(DISTINCT label) AS ml, max(conf) AS conf FROM kept GROUP BY rid)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_base, 0) AS BIGINT) AS n_base, CAST(first_word AS BIGINT) AS first_word, CAST(last_word AS BIGINT) AS last_word,
  coalesce(array_to_string(bl, ','), '') AS base_labels, coalesce(array_to_string(list_sort(list_distinct(list_concat(coalesce(bl, []), coalesce(ml, [])))), ','), '') AS labels,
  CAST(greatest(coalesce(conf, 0), CASE WHEN n_base > 0 THEN 75 ELSE 0 END) / 100.0 AS DOUBLE) AS score
FROM n LEFT JOIN b USING (rid) LEFT JOIN k USING (rid)
"""

"""Personal data by bootstrapped contextual extraction.

Seeds are the identifiers that strict patterns find (mail, network, card and phone), each as a whole value, and long mixed
hexadecimal values (secrets). The word just before a seed or before an identifier-like token (a run with digits, or groups of
digits with spaces, dots, hyphens and brackets) is a lexical pattern. Spark scores the graph of patterns and instances for a
fixed number of rounds: a pattern is as good as the instances it extracts, an instance as good as its best pattern, seeds stay
certain, and instances that have become good support patterns as seeds do. Patterns that end with high confidence and enough
support discover values that no strict pattern covers. The graph is only ever grouped and joined: a hot pattern is
pre-aggregated, the few good patterns are broadcast behind a check of their number, and skewed sides of joins can be split.

Offsets come without leaving SQL functions: a text split at the matches and the matches themselves give all positions. Lengths
are summed by blocks and spans of a kind searched by halving, so that a text with many thousands of matches takes time and room
in proportion. The regular expressions are written so that Java's matcher runs them in
linear time and without recursion on texts of any length.

Defined results: a null text is empty and has no spans; repeated rows get the same spans; rows with the same id and
different texts are told apart by a digest of the text; of overlapping spans of different kinds all stay, while discovered
spans that overlap a base span are left out; an empty table gives an empty table; extra columns, whatever their names, are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import materialise, whole_text, with_places

KINDS = ("email", "ip", "card", "phone", "secret")
#: The base patterns, in linear form: possessive, and starting only where a leftmost match can start.
EMAIL = "(?:(?<![A-Za-z0-9._%+-])|\\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\\.[A-Za-z0-9-]++)++"
IP = "(?:(?<![0-9])|\\G)[0-9]++(?:\\.[0-9]++){3}"
CARD = "[0-9](?:[\\x20-]?[0-9])++"
PHONE = "\\+[0-9][\\x20().0-9-]+[0-9]"
#: An identifier-like token: groups of digits, or a run of six or more characters with a digit among them.
GROUPS = "[0-9]{2,}+\\)?+(?:[\\x20.-]\\(?+[0-9]{2,}+\\)?+)++"
SLOT = f"(?:\\(|(?<![A-Za-z0-9._%+@-])|\\G){GROUPS}|(?:(?<![A-Za-z0-9._%+@-])|\\G)(?=[A-Za-z._%+@-]*+[0-9])[A-Za-z0-9._%+@-]{{6,}}+"
LEAST_SLOT = 6
#: The last word before a value, with up to four marks or spaces after it.
CONTEXT = "(\\p{L}+[^\\p{L}\\p{N}]{1,4})$"
SECRET = "^(?=[0-9a-f]*[a-f])(?=[0-9a-f]*[0-9])[0-9a-f]{16,}$"
ROUNDS, CONFIDENCE, LEAST_SEEDS = 3, 0.6, 5
#: Patterns that may be broadcast, of some 50 bytes each.
BROADCAST_PATTERNS = 200_000

_SPAN = "struct<k:int,s:int,e:int,v:string,c:string>"


def _cut(pattern: str, gate: Column, kind: int) -> Column:
    """Pieces and matches of the text where the gate is open, else nothing."""
    return F.when(gate, F.struct(F.split(F.col("text"), pattern, -1).alias("p"), F.regexp_extract_all(F.col("text"), F.lit(pattern), F.lit(0)).alias("m"))).alias(f"cut{kind}")


def _spans(kind: int, valid: str) -> Column:
    """The valid spans of a kind, with the contexts before them."""
    c = f"cut{kind}"
    item = f"named_struct('k', {kind}, 's', s, 'e', s + length({c}.m[i]), 'v', {c}.m[i], 'c', right({c}.p[i], 40))"
    context = CONTEXT.replace("\\", "\\\\")
    return F.expr(f"""CASE WHEN size({c}_at) = 0 THEN CAST(array() AS array<{_SPAN}>) ELSE transform(filter(transform({c}_at, (s, i) -> {item}), x -> {valid}),
        x -> named_struct('k', x.k, 's', x.s, 'e', x.e, 'v', x.v, 'c', lower(regexp_extract(x.c, '{context}', 1)))) END""")


def _beside() -> Column:
    """The slots with a context that overlap no base span. Many spans are searched by halving: those of a kind lie in order, apart from each other."""
    few = "exists(base, b -> b.s < x.e AND x.s < b.e)"

    def hit(k: int) -> str:
        last = f"""aggregate(sequence(1, 31), named_struct('lo', 0, 'hi', size(base{k})), (a, _) -> CASE WHEN a.lo >= a.hi THEN a
            WHEN base{k}[CAST((a.lo + a.hi) div 2 AS INT)].s < x.e THEN named_struct('lo', CAST((a.lo + a.hi) div 2 AS INT) + 1, 'hi', a.hi)
            ELSE named_struct('lo', a.lo, 'hi', CAST((a.lo + a.hi) div 2 AS INT)) END, a -> a.lo - 1)"""
        return f"coalesce(get(base{k}, {last}).e > x.s, false)"

    many = " OR ".join(hit(k) for k in range(4))
    return F.expr(f"CASE WHEN size(base) <= 32 THEN filter(slot, x -> x.c <> '' AND NOT {few}) ELSE filter(slot, x -> x.c <> '' AND NOT ({many})) END")


def located(docs: DataFrame) -> DataFrame:
    """doc_id, mark (digest of the text), base (valid base spans) and slots (identifier-like tokens beside them), all with their contexts."""
    t = F.col("text")
    whole = docs.select("doc_id", whole_text().alias("text"))
    part = "x.v RLIKE '^0*(25[0-5]|2[0-4][0-9]|1?[0-9]?[0-9])[.]0*(25[0-5]|2[0-4][0-9]|1?[0-9]?[0-9])[.]0*(25[0-5]|2[0-4][0-9]|1?[0-9]?[0-9])[.]0*(25[0-5]|2[0-4][0-9]|1?[0-9]?[0-9])$'"
    digits = "length(translate(x.v, '+ ().-', ''))"
    kinds = (
        (EMAIL, F.contains(t, F.lit("@")), "true"),
        (IP, t.rlike("[0-9]\\.[0-9]"), part),
        (CARD, t.rlike("[0-9](?:[\\x20-]?[0-9]){12}"), "length(translate(x.v, ' -', '')) BETWEEN 13 AND 19 AND luhn_check(translate(x.v, ' -', ''))"),
        (PHONE, F.contains(t, F.lit("+")), f"{digits} BETWEEN 9 AND 15"),
        (SLOT, t.rlike("[0-9]"), f"length(x.v) >= {LEAST_SLOT}"),
    )
    cut = whole.select("doc_id", F.xxhash64("text").alias("mark"), *[_cut(p, gate, k) for k, (p, gate, _) in enumerate(kinds)])
    placed = with_places(cut, *[f"cut{k}" for k in range(len(kinds))])
    spans = placed.select("doc_id", "mark", *[_spans(k, valid).alias(f"base{k}" if k < 4 else "slot") for k, (*_, valid) in enumerate(kinds)])
    joined = spans.withColumn("base", F.concat(*[f"base{k}" for k in range(4)]))
    return joined.select("doc_id", "mark", "base", _beside().alias("slots"))


def patterns(rows: DataFrame) -> DataFrame:
    """(c, kind, conf, seeds): lexical patterns that end with high confidence, from the rows of ``located``."""
    # Every row of an exploded span is small: it carries nothing of its document.
    each = lambda name, seed: rows.select(F.explode(name).alias("x")).where("x.c <> ''").select(F.col("x.c").alias("c"), F.col("x.v").alias("v"), seed.alias("seed"))
    secret = F.when(F.col("x.v").rlike(SECRET), F.lit(4)).otherwise(F.lit(-1))
    edges = materialise(each("base", F.col("x.k")).unionByName(each("slots", secret)).distinct(), "edges")
    sizes = edges.groupBy("c").agg(F.countDistinct("v").alias("n"))
    # Instances of certain kind; the others begin at nothing.
    scores = edges.where("seed >= 0").select("v", F.col("seed").alias("kind"), F.lit(1.0).alias("score")).distinct()
    fixed = scores
    found = None
    for _ in range(ROUNDS):
        good = edges.select("c", "v").distinct().join(scores, "v").groupBy("c", "kind").agg(F.sum("score").alias("got"), F.sum((F.col("score") >= CONFIDENCE).cast("long")).alias("seeds"))
        found = materialise(good.join(sizes, "c").select("c", "kind", (F.col("got") / (F.col("n") + 1)).alias("conf"), "seeds"), "patterns")
        able = found.where((F.col("conf") >= CONFIDENCE / 2) & (F.col("seeds") >= LEAST_SEEDS))
        reach = edges.where("seed < 0").select("c", "v").distinct().join(_small(able), "c")
        scores = fixed.unionByName(reach.groupBy("v", "kind").agg((F.max("conf") * 0.9).alias("score")))
    sure = found.where((F.col("conf") >= CONFIDENCE) & (F.col("seeds") >= LEAST_SEEDS))
    return sure.groupBy("c").agg(F.max(F.struct("conf", (-F.col("kind")).alias("neg"), "seeds")).alias("b")).select("c", (-F.col("b.neg")).alias("kind"), "b.conf", "b.seeds")


def _small(found: DataFrame) -> DataFrame:
    """Patterns, broadcast where their number allows it."""
    return F.broadcast(found) if found.count() <= BROADCAST_PATTERNS else found


def find(docs: DataFrame) -> DataFrame:
    """doc_id, base and extra spans (arrays of kind, start, end, value, context) of every document."""
    rows = materialise(located(docs), "located")
    sure = materialise(patterns(rows), "sure")
    slots = rows.select(F.col("doc_id").alias("d"), F.col("mark").alias("m"), F.explode("slots").alias("x"))
    more = slots.withColumn("c", F.col("x.c")).join(_small(sure.select("c", "kind")), "c").groupBy("d", "m").agg(
        F.sort_array(F.collect_set(F.struct(F.col("kind").cast("int").alias("k"), F.col("x.s").alias("s"), F.col("x.e").alias("e"), F.col("x.v").alias("v"), F.col("c")))).alias("extra")
    )
    joined = rows.join(more, rows["doc_id"].eqNullSafe(more["d"]) & (rows["mark"] == more["m"]), "left")
    return joined.select("doc_id", "base", F.coalesce("extra", F.expr(f"CAST(array() AS array<{_SPAN}>)")).alias("extra"))


def report(docs: DataFrame) -> DataFrame:
    names = F.array(*[F.lit(k) for k in KINDS])
    text_of = lambda spans: F.array_join(F.transform(spans, lambda x: F.concat_ws(":", F.get(names, x["k"]), x["s"], x["e"])), ",")
    count = lambda k: F.size(F.filter("base", lambda x: x["k"] == k)).cast("long").alias(f"n_{KINDS[k]}")
    every = F.sort_array(F.concat("base", "extra"))
    found = find(docs.select("doc_id", "text"))
    return found.select(
        "doc_id", *[count(k) for k in range(4)], F.sha2(text_of(F.col("base")), 256).alias("base_sha256"), text_of(every).alias("spans"),
        F.size("extra").cast("long").alias("n_discovered"), (F.size("base") + F.size("extra")).cast("long").alias("n_spans"),
    )


_GROUPS = "\\(?[0-9]{2,}\\)?(?:[\\x20.-]\\(?[0-9]{2,}\\)?)+"
_RUN = f"{_GROUPS}|[A-Za-z0-9._%+@-]+"
_ORACLE_KINDS = (
    ("email", "[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\\.[A-Za-z0-9-]+)+", "true"),
    ("ip", "[0-9]+(?:\\.[0-9]+)(?:\\.[0-9]+)(?:\\.[0-9]+)", "list_max(list_transform(string_split(v, '.'), lambda q: CAST(q AS DECIMAL(38,0)))) <= 255"),
    ("card", "[0-9](?:[\\x20-]?[0-9])+", "length(regexp_replace(v, '[^0-9]', '', 'g')) BETWEEN 13 AND 19 AND luhn(regexp_replace(v, '[^0-9]', '', 'g'))"),
    ("phone", "\\+[0-9][\\x20().0-9-]+[0-9]", "length(regexp_replace(v, '[^0-9]', '', 'g')) BETWEEN 9 AND 15"),
)


def _kind_sql(k: int, name: str, pattern: str, valid: str) -> str:
    luhn = "list_sum(list_transform(range(1, length(dg) + 1), lambda i: CASE WHEN (length(dg) - i) % 2 = 0 THEN CAST(dg[i] AS INT) ELSE (CAST(dg[i] AS INT) * 2) // 10 + (CAST(dg[i] AS INT) * 2) % 10 END)) % 10 = 0"
    valid = valid.replace("luhn(regexp_replace(v, '[^0-9]', '', 'g'))", luhn)
    return f"""
{name}_m AS (SELECT rid, string_split_regex(text, '{pattern}') AS p, regexp_extract_all(text, '{pattern}') AS m FROM t WHERE regexp_matches(text, '{pattern}')),
{name}_u AS (SELECT rid, p, m, unnest(range(1, len(m) + 1)) AS i FROM {name}_m),
{name}_s AS (SELECT rid, {k} AS k, list_sum(list_transform(p[1:i], lambda q: length(q))) + coalesce(list_sum(list_transform(m[1:i-1], lambda q: length(q))), 0) AS s, m[i] AS v, regexp_replace(m[i], '[^0-9]', '', 'g') AS dg, lower(regexp_extract(right(p[i], 40), '{CONTEXT}', 1)) AS c FROM {name}_u),
{name}_v AS (SELECT rid, k, s, s + length(v) AS e, v, c FROM {name}_s WHERE {valid})"""


ORACLE = f"""
WITH t AS (SELECT row_number() OVER () AS rid, doc_id, coalesce(text, '') AS text FROM documents), {",".join(_kind_sql(k, *x) for k, x in enumerate(_ORACLE_KINDS))},
base AS (SELECT * FROM email_v UNION ALL SELECT * FROM ip_v UNION ALL SELECT * FROM card_v UNION ALL SELECT * FROM phone_v),
rm AS (SELECT rid, string_split_regex(text, '{_RUN}') AS p, regexp_extract_all(text, '{_RUN}') AS m FROM t),
ru AS (SELECT rid, text, unnest(m) AS v, unnest(range(1, len(m) + 1)) AS i, unnest(list_transform(p[1:len(m)], lambda q: length(q))) AS lp FROM rm JOIN t USING (rid)),
rp AS (SELECT rid, text, v, sum(lp + length(v)) OVER (PARTITION BY rid ORDER BY i) - length(v) AS s FROM ru),
sg AS (SELECT rid, v, s, s + length(v) AS e, text FROM rp WHERE regexp_full_match(v, '{_GROUPS}') OR (length(v) >= 6 AND regexp_matches(v, '[0-9]'))),
sl AS (SELECT *, lag(e, 1, 0) OVER (PARTITION BY rid ORDER BY s) AS prev FROM sg),
sc AS (SELECT rid, v, s, e, lower(regexp_extract(substr(text, CAST(greatest(s - 40, prev) + 1 AS BIGINT), CAST(s - greatest(s - 40, prev) AS BIGINT)), '{CONTEXT}', 1)) AS c FROM sl WHERE length(v) >= {LEAST_SLOT}),
sx AS (SELECT * FROM sc WHERE c <> '' AND NOT EXISTS (SELECT 1 FROM base b WHERE b.rid = sc.rid AND b.s < sc.e AND sc.s < b.e)),
ed AS (SELECT DISTINCT c, v, k AS seed FROM base WHERE c <> ''
       UNION SELECT DISTINCT c, v, CASE WHEN regexp_matches(v, '^[0-9a-f]{{16,}}$') AND regexp_matches(v, '[a-f]') AND regexp_matches(v, '[0-9]') THEN 4 ELSE -1 END AS seed FROM sx),
sz AS (SELECT c, count(DISTINCT v) AS n FROM ed GROUP BY c), cv AS (SELECT DISTINCT c, v FROM ed), un AS (SELECT DISTINCT c, v FROM ed WHERE seed < 0),
s0 AS (SELECT DISTINCT v, seed AS kind, 1.0::DOUBLE AS score FROM ed WHERE seed >= 0),
f1 AS (SELECT c, kind, sum(score) / (any_value(n) + 1) AS conf, count(*) FILTER (score >= {CONFIDENCE}) AS seeds FROM cv JOIN s0 USING (v) JOIN sz USING (c) GROUP BY c, kind),
s1 AS (SELECT * FROM s0 UNION ALL SELECT v, kind, max(conf) * 0.9::DOUBLE FROM un JOIN f1 USING (c) WHERE conf >= {CONFIDENCE / 2} AND seeds >= {LEAST_SEEDS} GROUP BY v, kind),
f2 AS (SELECT c, kind, sum(score) / (any_value(n) + 1) AS conf, count(*) FILTER (score >= {CONFIDENCE}) AS seeds FROM cv JOIN s1 USING (v) JOIN sz USING (c) GROUP BY c, kind),
s2 AS (SELECT * FROM s0 UNION ALL SELECT v, kind, max(conf) * 0.9::DOUBLE FROM un JOIN f2 USING (c) WHERE conf >= {CONFIDENCE / 2} AND seeds >= {LEAST_SEEDS} GROUP BY v, kind),
f3 AS (SELECT c, kind, sum(score) / (any_value(n) + 1) AS conf, count(*) FILTER (score >= {CONFIDENCE}) AS seeds FROM cv JOIN s2 USING (v) JOIN sz USING (c) GROUP BY c, kind),
sure AS (SELECT c, arg_max(kind, struct_pack(a := conf, b := -kind)) AS kind FROM f3 WHERE conf >= {CONFIDENCE} AND seeds >= {LEAST_SEEDS} GROUP BY c),
extra AS (SELECT DISTINCT rid, kind AS k, s, e FROM sx JOIN sure USING (c)),
nm(k, name) AS (VALUES (0, 'email'), (1, 'ip'), (2, 'card'), (3, 'phone'), (4, 'secret')),
bj AS (SELECT rid, string_agg(name || ':' || CAST(s AS BIGINT) || ':' || CAST(e AS BIGINT), ',' ORDER BY k, s, e) AS j, count(*) FILTER (k = 0) AS n0, count(*) FILTER (k = 1) AS n1, count(*) FILTER (k = 2) AS n2, count(*) FILTER (k = 3) AS n3 FROM base JOIN nm USING (k) GROUP BY rid),
aj AS (SELECT rid, string_agg(name || ':' || CAST(s AS BIGINT) || ':' || CAST(e AS BIGINT), ',' ORDER BY k, s, e) AS j FROM (SELECT rid, k, s, e FROM base UNION ALL SELECT * FROM extra) JOIN nm USING (k) GROUP BY rid),
xj AS (SELECT rid, count(*) AS n FROM extra GROUP BY rid), bn AS (SELECT rid, count(*) AS n FROM base GROUP BY rid)
SELECT doc_id, CAST(coalesce(n0, 0) AS BIGINT) AS n_email, CAST(coalesce(n1, 0) AS BIGINT) AS n_ip, CAST(coalesce(n2, 0) AS BIGINT) AS n_card, CAST(coalesce(n3, 0) AS BIGINT) AS n_phone,
  sha256(coalesce(bj.j, '')) AS base_sha256, coalesce(aj.j, '') AS spans, CAST(coalesce(xj.n, 0) AS BIGINT) AS n_discovered, CAST(coalesce(xj.n, 0) + coalesce(bn.n, 0) AS BIGINT) AS n_spans
FROM t LEFT JOIN bj USING (rid) LEFT JOIN aj USING (rid) LEFT JOIN xj USING (rid) LEFT JOIN bn USING (rid)
"""

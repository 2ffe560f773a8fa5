"""Dictionaries, rules and documents of the experiments on the given tables, as DataFrames and as SQL."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.text import tokenize, tokens
from ..operators.kernel import spread_out
from ..sources.tables import table

CLASSES = 5
# The function words with two alternatives each in the setting with many rules.
FUNCTION_WORDS = ("the", "of", "and", "to", "in", "is", "that", "it")


#: Neighbouring function words that are also rewritten together, in three ways, so that their sites overlap those of the words.
FUNCTION_PAIRS = (("of", "the"), ("to", "the"), ("in", "the"), ("and", "the"), ("the", "of"), ("to", "in"), ("is", "that"))


def many_rules() -> list[tuple[int, list[str], list[str]]]:
    """(rule_id, lhs, rhs): two alternatives of every function word and three of every pair."""
    words = [(-10 * i - j, [w], alt) for i, w in enumerate(FUNCTION_WORDS, 1) for j, alt in ((1, [w + "x"]), (2, [w + "y", "z" + w]))]
    return words + [(-1000 - 10 * i - j, [a, b], [f"{a}{b}{'qrs'[j]}"]) for i, (a, b) in enumerate(FUNCTION_PAIRS) for j in range(3)]


def documents(spark: SparkSession, sf_dir: str, dealt: bool = False) -> DataFrame:
    """(doc_id, tokens). dealt: small tables go over the tasks as texts, before they are cut into tokens."""
    rows = table(spark, sf_dir, "documents")
    return tokenize(spread_out(rows.select("doc_id", "text")) if dealt else rows)


def chunks(spark: SparkSession, sf_dir: str, k: int) -> DataFrame:
    """(entity_id, tokens, class): consecutive k-token pieces of the test items, of equal ones that with the least id."""
    items = table(spark, sf_dir, "benchmark").select("item_id", tokens(F.col("text")).alias("t"))
    last = F.floor(F.size("t") / k) - 1
    cut = items.where(F.size("t") >= k).select("item_id", "t", F.explode(F.sequence(F.lit(0), last.cast("int"))).alias("c"))
    rows = cut.select((F.col("item_id") * 100 + F.col("c")).alias("entity_id"), F.slice("t", F.col("c") * k + 1, k).alias("tokens"), ((F.col("item_id") + F.col("c")) % CLASSES).cast("int").alias("class"))
    return rows.groupBy("tokens").agg(F.min(F.struct("entity_id", "class")).alias("m")).select("m.entity_id", "tokens", "m.class")


def bench(spark: SparkSession, sf_dir: str, k: int = 4, many: bool = False) -> tuple[DataFrame, DataFrame]:
    """(entities, rules): chunks altered by class so that only rules (1 to 3) or edit distance (4) find the original again."""
    c = chunks(spark, sf_dir, k)
    word = lambda name: F.concat(F.lit(name + "x"), F.col("entity_id").cast("string"))
    t = F.col("tokens")
    rest = lambda at: F.slice(t, at, k)
    last = F.element_at(t, -1)
    short = F.when(F.length(last) >= 6, F.expr("left(element_at(tokens, -1), length(element_at(tokens, -1)) - 1)")).otherwise(last)
    long = F.array(word("long"), word("form"), word("tail"))
    altered = (
        F.when(F.col("class") == 1, F.concat(F.slice(t, 1, 1), F.array(word("ab")), rest(4)))
        .when(F.col("class") == 2, F.concat(long, rest(3)))
        .when(F.col("class") == 3, F.concat(F.array(word("ab")), rest(3)))
        .when(F.col("class") == 4, F.concat(F.slice(t, 1, k - 1), F.array(short)))
        .otherwise(t)
    )
    entities = c.select("entity_id", altered.alias("tokens"))
    rule = lambda cls, n, a, b: c.where(F.col("class") == cls).select((F.col("entity_id") * 10 + n).alias("rule_id"), a.alias("lhs"), b.alias("rhs"))
    rules = (
        rule(1, 1, F.array(word("ab")), F.slice(t, 2, 2))
        .unionByName(rule(2, 2, F.slice(t, 1, 2), long))
        .unionByName(rule(3, 3, F.array(word("ab")), F.slice(t, 1, 2)))
        .unionByName(rule(3, 4, F.array(word("ab")), F.array(word("decoy"), last)))
    )
    if many:
        rules = rules.unionByName(spark.createDataFrame(many_rules(), "rule_id long, lhs array<string>, rhs array<string>"))
    return entities, rules


def _pieces(docs: DataFrame, k: int) -> DataFrame:
    """(doc_id, p, chunk): the k tokens from each place on, without the rest of the document."""
    return docs.select("doc_id", "tokens", F.posexplode("tokens").alias("p", "t")).select("doc_id", "p", F.slice("tokens", F.col("p") + 1, k).alias("chunk"))


def truth(spark: SparkSession, sf_dir: str, k: int = 4) -> DataFrame:
    """(doc_id, p, l, entity_id, class): every exact occurrence of an unaltered chunk."""
    at = _pieces(documents(spark, sf_dir), k)
    c = chunks(spark, sf_dir, k).select("entity_id", F.col("tokens").alias("chunk"), "class")
    return at.join(c, "chunk").select("doc_id", "p", F.lit(k).alias("l"), "entity_id", "class")


# The worked example, with names of our own.
EXAMPLE_ENTITIES = [(1, "google usa"), (2, "university of chicago usa"), (3, "uq au"), (4, "uw usa")]
EXAMPLE_RULES = [(1, "au", "australia"), (2, "univ", "university"), (3, "uq", "university of queensland"), (4, "uw", "university of washington"), (5, "uw", "university of waterloo")]
EXAMPLE_TEXT = "Ann Alpha (Univ. of Washington USA), Bob Beta (Univ. of Chicago USA), Cy Gamma (Google USA), Di Delta (University of Queensland Australia)"


# Entity, synonyms and span of the three pairs of the case study.
CASES = [
    (1, "moschcowitz disease", [("moschcowitz disease", "familial thrombotic thrombocytopenia purpura"), ("moschcowitz disease", "thrombotic thrombocytopenic purpura")], "thrombotic thrombocytopenic purpura"),
    (2, "the university of auckland nz", [("nz", "new zealand"), ("university", "univ")], "the university of aukland new zealand"),
    (3, "amazon database administrator", [("amazon", "amzn"), ("database", "databases")], "databases administrator in amzn"),
]


def example(spark: SparkSession) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(entities, rules, documents) of the worked example."""
    e = spark.createDataFrame([(i, t.split()) for i, t in EXAMPLE_ENTITIES], "entity_id long, tokens array<string>")
    r = spark.createDataFrame([(i, a.split(), b.split()) for i, a, b in EXAMPLE_RULES], "rule_id long, lhs array<string>, rhs array<string>")
    return e, r, spark.createDataFrame([(1, EXAMPLE_TEXT)], "doc_id long, text string")


# Visible text of a page: without scripts, styles, comments and tags, the common entities decoded.
_STRIPPED = r"regexp_replace(regexp_replace(html, '<script\b.*?</script\s*>|<style\b.*?</style\s*>|<!--.*?-->', ' ', 'gis'), '<[^>]*>', ' ', 'g')"
VISIBLE_SQL = f"replace(replace(replace(replace(replace({_STRIPPED}, '&lt;', '<'), '&gt;', '>'), '&quot;', '\"'), '&nbsp;', ' '), '&amp;', '&')"


def _greedy_sql() -> str:
    """chosen: sites of an entity from the heaviest on (then the leftmost, then the shortest), each if it overlaps none taken before."""
    return """
ranked AS (SELECT *, row_number() OVER (PARTITION BY entity_id ORDER BY weight DESC, start, stop) AS k FROM sites),
walk AS (SELECT entity_id, 0 AS k, CAST([] AS STRUCT(a BIGINT, b BIGINT)[]) AS taken FROM (SELECT DISTINCT entity_id FROM sites)
  UNION ALL SELECT w.entity_id, r.k, CASE WHEN len(list_filter(w.taken, lambda o: o.a < r.stop AND r.start < o.b)) = 0 THEN w.taken || [{'a': CAST(r.start AS BIGINT), 'b': CAST(r.stop AS BIGINT)}] ELSE w.taken END
  FROM walk w JOIN ranked r ON r.entity_id = w.entity_id AND r.k = w.k + 1),
spans AS (SELECT entity_id, unnest(arg_max(taken, k)) AS t FROM walk GROUP BY entity_id),
chosen AS (SELECT sites.* FROM sites JOIN spans ON sites.entity_id = spans.entity_id AND start = t.a AND stop = t.b)"""


REWRITE_SQL = """\
sides AS (SELECT rule_id, 'lr' AS direction, lhs AS m, rhs AS r FROM rules UNION ALL SELECT rule_id, 'rl', rhs, lhs FROM rules),
app AS (SELECT entity_id, rule_id, direction, i AS start, i + len(m) AS stop, r FROM
  (SELECT entity_id, tokens, unnest(range(len(tokens))) AS i FROM entities) e JOIN sides ON e.tokens[i + 1] = m[1] AND e.tokens[i + 1 : i + len(m)] = m),
sites AS (SELECT entity_id, start, stop, count(*) AS weight FROM app GROUP BY ALL),""" + _greedy_sql() + """,
line AS (SELECT *, row_number() OVER (PARTITION BY entity_id ORDER BY start) AS k, count(*) OVER (PARTITION BY entity_id) AS last FROM chosen),
ways AS (SELECT entity_id, start, stop, CAST(NULL AS VARCHAR[]) AS r, 0 AS used FROM chosen UNION ALL SELECT entity_id, start, stop, r, 1 FROM app JOIN chosen USING (entity_id, start, stop)),
built AS (SELECT entity_id, 0 AS k, CAST(0 AS BIGINT) AS at, CAST([] AS VARCHAR[]) AS done, 0 AS used FROM entities
  UNION ALL SELECT b.entity_id, l.k, l.stop, b.done || e.tokens[b.at + 1 : l.start] || coalesce(w.r, e.tokens[l.start + 1 : l.stop]), b.used + w.used
  FROM built b JOIN line l ON l.entity_id = b.entity_id AND l.k = b.k + 1 JOIN ways w ON w.entity_id = l.entity_id AND w.start = l.start JOIN entities e ON e.entity_id = b.entity_id),
whole AS (SELECT b.entity_id, b.done || e.tokens[b.at + 1 :] AS tokens, min(b.used) AS used FROM built b JOIN entities e USING (entity_id)
  LEFT JOIN (SELECT entity_id, max(k) AS last FROM line GROUP BY entity_id) n USING (entity_id) WHERE b.k = coalesce(n.last, 0) GROUP BY ALL),
forms AS (SELECT entity_id, tokens FROM whole)"""


def bench_sql(k: int = 4, rules: bool = True, many: bool = False, docs: str | None = None) -> str:
    """CTEs docs, chunks, entities, rules, app, sites, forms: the dictionary and its derived forms."""
    none = "" if rules else " AND false"
    docs = docs or "SELECT doc_id, regexp_extract_all(lower(coalesce(text, '')), '[\\p{L}\\p{N}]+') AS tokens FROM documents"
    extra = "".join(f"\n  UNION ALL SELECT {i}, {a}, {b}" for i, a, b in many_rules()) if many else ""
    return f"""
docs AS ({docs}),
items AS (SELECT item_id, regexp_extract_all(lower(text), '[\\p{{L}}\\p{{N}}]+') AS t FROM benchmark),
cut AS (SELECT item_id, t, unnest(range(len(t) // {k})) AS c FROM items),
chunks AS (SELECT tokens, min(id) AS entity_id, arg_min(cls, id) AS class FROM
  (SELECT t[c * {k} + 1 : c * {k} + {k}] AS tokens, item_id * 100 + c AS id, (item_id + c) % {CLASSES} AS cls FROM cut) GROUP BY tokens),
named AS (SELECT *, 'abx' || entity_id AS ab, ['longx' || entity_id, 'formx' || entity_id, 'tailx' || entity_id] AS long FROM chunks),
entities AS (SELECT entity_id, CASE class
  WHEN 1 THEN tokens[1:1] || [ab] || tokens[4:] WHEN 2 THEN long || tokens[3:] WHEN 3 THEN [ab] || tokens[3:]
  WHEN 4 THEN tokens[1:{k - 1}] || [CASE WHEN length(tokens[{k}]) >= 6 THEN left(tokens[{k}], length(tokens[{k}]) - 1) ELSE tokens[{k}] END]
  ELSE tokens END AS tokens FROM named),
rules AS (
  SELECT entity_id * 10 + 1 AS rule_id, [ab] AS lhs, tokens[2:3] AS rhs FROM named WHERE class = 1{none}
  UNION ALL SELECT entity_id * 10 + 2, tokens[1:2], long FROM named WHERE class = 2{none}
  UNION ALL SELECT entity_id * 10 + 3, [ab], tokens[1:2] FROM named WHERE class = 3{none}
  UNION ALL SELECT entity_id * 10 + 4, [ab], ['decoyx' || entity_id, tokens[{k}]] FROM named WHERE class = 3{none}{extra}),
""" + REWRITE_SQL


def mentions_sql(num: int, den: int, k: int = 4, rules: bool = True, measure: str = "jaccard", base: str | None = None, **options: object) -> str:
    """CTEs, after those of the dictionary or of `base`, up to mentions (doc_id, p, l, entity_id, score): every window with enough known tokens against every form.

    For the overlap measure num is the least number of common tokens and den the longest window.
    """
    need = {"jaccard": f"({num} * l + {den - 1}) // {den}", "dice": f"({num} * l + {2 * den - num - 1}) // {2 * den - num}", "cosine": f"({num * num} * l + {den * den - 1}) // {den * den}", "overlap": f"{num}"}[measure]
    high = {"jaccard": f"(max(n) * {den} + {num - 1}) // {num}", "dice": f"(max(n) * {2 * den - num} + {num - 1}) // {num}", "cosine": f"(max(n) * {den * den} + {num * num - 1}) // {num * num}", "overlap": f"{den} + 0 * max(n)"}[measure]
    low = {"jaccard": f"(min(n) * {num}) // {den}", "dice": f"(min(n) * {num}) // {2 * den - num}", "cosine": f"(min(n) * {num * num}) // {den * den}", "overlap": f"{num}"}[measure]
    good = {"jaccard": f"{den} * ov >= {num} * (n + l - ov)", "dice": f"{2 * den} * ov >= {num} * (n + l)", "cosine": f"{den * den} * ov * ov >= {num * num} * n * l", "overlap": f"ov >= {num}"}[measure]
    score = {"jaccard": "ov / (n + l - ov)", "dice": "2 * ov / (n + l)", "cosine": "ov / sqrt(n * l)", "overlap": "CAST(ov AS DOUBLE)"}[measure]
    return f"""{base or bench_sql(k, rules, **options)},
f AS (SELECT entity_id, tokens, len(tokens) AS n, row_number() OVER () AS form FROM forms),
lim AS (SELECT greatest(1, {low}) AS lo, {high} AS hi FROM f),
ft AS (SELECT form, entity_id, n, tok, count(*) AS cf FROM (SELECT form, entity_id, n, unnest(tokens) AS tok FROM f) GROUP BY ALL),
dt AS (SELECT doc_id, unnest(tokens) AS tok, unnest(range(len(tokens))) AS pos FROM docs),
dv AS (SELECT doc_id, pos, tok, CAST(tok IN (SELECT tok FROM ft) AS INT) AS ok FROM dt),
cum AS (SELECT *, sum(ok) OVER (PARTITION BY doc_id ORDER BY pos) AS c FROM dv),
win AS (SELECT a.doc_id, a.pos AS p, l FROM (SELECT cum.*, unnest(range(lo, hi + 1)) AS l FROM cum, lim) a
  JOIN cum b ON a.doc_id = b.doc_id AND b.pos = a.pos + l - 1 WHERE b.c - a.c + a.ok >= {need}),
wt AS (SELECT w.doc_id, w.p, w.l, tok, count(*) AS cw FROM
  (SELECT doc_id, p, l, unnest(range(p, p + l)) AS pos FROM win) w JOIN dv USING (doc_id, pos) WHERE ok = 1 GROUP BY ALL),
ov AS (SELECT doc_id, p, l, entity_id, form, n, sum(least(cw, cf)) AS ov FROM wt JOIN ft USING (tok) GROUP BY ALL),
mentions AS (SELECT doc_id, p, l, entity_id, max({score}) AS score FROM ov WHERE {good} GROUP BY ALL)"""


ORDER_SQL = """,
tf AS (SELECT tok, count(*) AS freq FROM (SELECT unnest(tokens) AS tok FROM forms) GROUP BY tok),
ord AS (SELECT tok AS token, freq, CAST(row_number() OVER (ORDER BY freq, tok) AS INT) AS rank FROM tf),
et AS (SELECT entity_id, tokens, len(tokens) AS n, unnest(tokens) AS token FROM forms),
fp AS (SELECT et.*, row_number() OVER (PARTITION BY entity_id, tokens ORDER BY rank) AS pos FROM et JOIN ord USING (token)),
tp AS (SELECT entity_id, tokens, CAST(n AS INT) AS n, token, CAST(min(pos) AS INT) AS pos FROM fp GROUP BY ALL)"""


def prefixes_sql(num: int, den: int, base: str) -> str:
    """CTEs, after those of a dictionary, for Jaccard: front (doc_id, p, l, rank, tok), the distinct valid tokens in the prefix of every window
    that holds enough of them; lists (token, n, entity_id, least, entries); cand (doc_id, p, l, entity_id); mentions, from the candidates."""
    fits = f"l BETWEEN greatest(1, n * {num} // {den}) AND (n * {den} + {num - 1}) // {num}"
    return f"""{base}{ORDER_SQL},
f AS (SELECT entity_id, tokens, len(tokens) AS n, row_number() OVER () AS form FROM forms),
lim AS (SELECT greatest(1, (min(n) * {num}) // {den}) AS lo, (max(n) * {den} + {num - 1}) // {num} AS hi FROM f),
cf AS (SELECT form, tok, count(*) AS cf FROM (SELECT form, unnest(tokens) AS tok FROM f) GROUP BY ALL),
dv AS (SELECT doc_id, pos, tok, rank FROM (SELECT doc_id, unnest(tokens) AS tok, unnest(range(len(tokens))) AS pos FROM docs) LEFT JOIN ord ON tok = token),
cum AS (SELECT doc_id, pos, CAST(rank IS NOT NULL AS INT) AS ok, count(rank) OVER (PARTITION BY doc_id ORDER BY pos) AS c FROM dv),
win AS (SELECT a.doc_id, a.pos AS p, l, ({num} * l + {den - 1}) // {den} AS need FROM (SELECT cum.*, unnest(range(lo, hi + 1)) AS l FROM cum, lim) a
  JOIN cum b ON a.doc_id = b.doc_id AND b.pos = a.pos + l - 1 WHERE b.c - a.c + a.ok >= ({num} * l + {den - 1}) // {den}),
wt AS (SELECT w.doc_id, w.p, w.l, need, tok, rank, count(*) AS cw FROM (SELECT *, unnest(range(p, p + l)) AS pos FROM win) w JOIN dv USING (doc_id, pos) WHERE rank IS NOT NULL GROUP BY ALL),
fr AS (SELECT *, sum(cw) OVER (PARTITION BY doc_id, p, l ORDER BY rank) - cw AS prior, sum(cw) OVER (PARTITION BY doc_id, p, l) AS k FROM wt),
front AS (SELECT doc_id, p, l, rank, tok FROM fr WHERE prior < k - need + 1),
lists AS (SELECT token, n, entity_id, min(pos) AS least, count(*) AS entries FROM tp GROUP BY ALL),
cand AS (SELECT DISTINCT doc_id, p, l, entity_id FROM front JOIN lists ON tok = token WHERE least <= n - (n * {num} + {den - 1}) // {den} + 1 AND {fits}),
po AS (SELECT doc_id, p, l, entity_id, form, n, sum(least(cw, cf)) AS ov FROM (SELECT cand.*, form, n FROM cand JOIN f USING (entity_id) WHERE {fits}) c JOIN wt USING (doc_id, p, l) JOIN cf USING (form, tok) GROUP BY ALL),
mentions AS (SELECT doc_id, p, l, entity_id, max(ov / (n + l - ov)) AS score FROM po WHERE {den} * ov >= {num} * (n + l - ov) GROUP BY ALL)"""


# Words of part names and the phrases that the dictionary writes for them.
PART_WORDS = {"red": "crimson", "blue": "azure", "small": "pint sized", "large": "full size", "old": "pre owned", "new": "brand new", "gear": "cog wheel", "plate": "flat stock"}
# Words of order priorities and the phrases that the documents write for them.
ORDER_WORDS = {"low": "no hurry", "medium": "in due time", "high": "next day", "urgent": "at once please", "not specified": "whenever it suits"}
#: Keys that go into one document of a brand or customer, so that no document grows with the table.
PART_BLOCK, ORDER_BLOCK = 10_000, 1_000_000


def _phrased(words: dict[str, str]):  # noqa: ANN202
    """A function of a token array that writes the phrase for every single word that has one."""
    phrase = lambda w: F.coalesce(*(F.when(w == a, F.array(*map(F.lit, b.split()))) for a, b in words.items() if " " not in a), F.array(w))
    return lambda t: F.flatten(F.transform(t, phrase))


def _rules(spark: SparkSession, words: dict[str, str]) -> DataFrame:
    return spark.createDataFrame([(i, a.split(), b.split()) for i, (a, b) in enumerate(words.items(), 1)], "rule_id long, lhs array<string>, rhs array<string>")


def _listed(rows: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Of rows (doc_id, k, entity_id, class, tokens): the documents that list their tokens by k, and where each row stands there."""
    docs = rows.groupBy("doc_id").agg(F.flatten(F.transform(F.array_sort(F.collect_list(F.struct("k", "tokens"))), lambda x: x["tokens"])).alias("tokens"))
    before = Window.partitionBy("doc_id").orderBy("k").rowsBetween(Window.unboundedPreceding, -1)
    truth = rows.select("doc_id", F.coalesce(F.sum(F.size("tokens")).over(before), F.lit(0)).cast("int").alias("p"), F.size("tokens").alias("l"), "entity_id", "class")
    return docs, truth


def _parts(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """(rows as they are listed, entities): a description has the name, type, size and price of a part. Entities are altered by class:
    1 and 4 have phrases, which only rules bring back, 2 and 4 lack the type, 3 has a word more."""
    t = F.concat(tokens(F.col("p_name")), tokens(F.col("p_type")), F.array(F.concat(F.lit("s"), F.coalesce(F.col("p_size"), F.lit(0)).cast("string")), F.concat(F.lit("d"), F.floor(F.coalesce(F.col("p_retailprice"), F.lit(0.0))).cast("string"))))
    rows = table(spark, sf_dir, "part").select("p_partkey", F.coalesce(F.regexp_extract("p_brand", "([0-9]+)", 1).try_cast("long"), F.lit(0)).alias("b"), t.alias("tokens"))
    first = rows.groupBy("tokens").agg(F.min("p_partkey").alias("entity_id")).withColumn("class", F.pmod("entity_id", F.lit(CLASSES)).cast("int"))
    phrased, n = _phrased(PART_WORDS), F.size("tokens")
    own = F.when(F.col("class").isin(1, 4), phrased(F.col("tokens"))).otherwise(F.col("tokens"))
    cut = lambda t: F.concat(F.slice(t, 1, F.size(t) - 3), F.slice(t, -2, 2))
    altered = F.when(F.col("class").isin(2, 4) & (n > 3), cut(own)).when(F.col("class") == 3, F.concat(F.array(F.lit("genuine")), own)).otherwise(own)
    listed = rows.join(first, "tokens").select((F.col("b") * 1_000_000 + F.floor(F.col("p_partkey") / PART_BLOCK)).alias("doc_id"), F.col("p_partkey").alias("k"), "entity_id", "class", "tokens")
    return listed, first.select("entity_id", altered.alias("tokens"))


def part_names(spark: SparkSession, sf_dir: str, typed: bool = False) -> DataFrame:
    """(id, tokens): the different names of parts, or names with types, each with its least key."""
    text = F.concat(tokens(F.col("p_name")), tokens(F.col("p_type"))) if typed else tokens(F.col("p_name"))
    return table(spark, sf_dir, "part").select("p_partkey", text.alias("tokens")).where("size(tokens) > 0").groupBy("tokens").agg(F.min("p_partkey").alias("id")).select("id", "tokens")


def part_phrased(t: Column) -> Column:
    """Tokens of a name with the phrases of PART_WORDS."""
    return _phrased(PART_WORDS)(t)


def part_word_rules(spark: SparkSession) -> DataFrame:
    return _rules(spark, PART_WORDS)


def part_names_sql() -> str:
    """CTEs docs (names with types), entities (names), rules and forms."""
    words = "regexp_extract_all(lower(coalesce({}, '')), '[\\p{{L}}\\p{{N}}]+')".format
    named = lambda t, k: f"SELECT min(p_partkey) AS {k}, tokens FROM (SELECT p_partkey, {t} AS tokens FROM part) WHERE len(tokens) > 0 GROUP BY tokens"
    return f"""
docs AS ({named(words("p_name") + " || " + words("p_type"), "doc_id")}),
entities AS ({named(words("p_name"), "entity_id")}),
rules AS ({_rules_sql(PART_WORDS)}),
""" + REWRITE_SQL


def part(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(entities, rules, documents): long documents of part descriptions by brand and block of keys."""
    listed, entities = _parts(spark, sf_dir)
    return entities, _rules(spark, PART_WORDS), _listed(listed)[0]


def part_truth(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _listed(_parts(spark, sf_dir)[0])[1]


_LISTED_SQL = """
docs AS (SELECT doc_id, flatten(list(tokens ORDER BY k)) AS tokens FROM listed GROUP BY doc_id),
truth AS (SELECT doc_id, coalesce(sum(len(tokens)) OVER (PARTITION BY doc_id ORDER BY k ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS p, len(tokens) AS l, entity_id, class FROM listed),"""


def _rules_sql(words: dict[str, str]) -> str:
    return " UNION ALL ".join(f"SELECT {i} AS rule_id, {a.split()} AS lhs, {b.split()} AS rhs" for i, (a, b) in enumerate(words.items(), 1))


def part_sql(rules: bool = True) -> str:
    case = " ".join(f"WHEN '{a}' THEN {b.split()}" for a, b in PART_WORDS.items())
    return f"""
named AS (SELECT p_partkey, coalesce(TRY_CAST(regexp_extract(p_brand, '([0-9]+)', 1) AS BIGINT), 0) AS b,
  regexp_extract_all(lower(coalesce(p_name, '')), '[\\p{{L}}\\p{{N}}]+') || regexp_extract_all(lower(coalesce(p_type, '')), '[\\p{{L}}\\p{{N}}]+') || ['s' || coalesce(p_size, 0), 'd' || CAST(floor(coalesce(p_retailprice, 0)) AS BIGINT)] AS tokens FROM part),
firsts AS (SELECT tokens, min(p_partkey) AS entity_id, CAST(min(p_partkey) % {CLASSES} AS INT) AS class FROM named GROUP BY tokens),
listed AS (SELECT b * 1000000 + p_partkey // {PART_BLOCK} AS doc_id, p_partkey AS k, entity_id, class, tokens FROM named JOIN firsts USING (tokens)),{_LISTED_SQL}
own AS (SELECT *, CASE WHEN class IN (1, 4) THEN flatten(list_transform(tokens, lambda w: CASE w {case} ELSE [w] END)) ELSE tokens END AS o FROM firsts),
entities AS (SELECT entity_id, CASE WHEN class IN (2, 4) AND len(tokens) > 3 THEN o[1 : len(o) - 3] || o[len(o) - 1 :] WHEN class = 3 THEN ['genuine'] || o ELSE o END AS tokens FROM own),
rules AS (SELECT * FROM ({_rules_sql(PART_WORDS)}) WHERE {str(rules).lower()}),
""" + REWRITE_SQL


def _orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders with their customer, day, priority and status as entities, and as documents write them, by class: 1 and 4 with a phrase for
    the priority, 2 and 4 without the status, 3 with a word more."""
    word = tokens(F.regexp_replace("o_orderpriority", "^[0-9]+", ""))
    head = F.array(F.concat(F.lit("c"), F.coalesce(F.col("o_custkey"), F.lit(0)).cast("string")), F.date_format("o_orderdate", "'d'yyyyMMdd"))
    status = tokens(F.col("o_orderstatus"))
    rows = table(spark, sf_dir, "orders").where("o_orderdate IS NOT NULL").select("o_orderkey", "o_custkey", head.alias("head"), word.alias("word"), status.alias("status"), F.pmod("o_orderkey", F.lit(CLASSES)).cast("int").alias("class"))
    said = F.array_join("word", " ")
    phrase = F.coalesce(*(F.when(said == a, F.array(*map(F.lit, b.split()))) for a, b in ORDER_WORDS.items()), F.col("word"))
    middle = F.when(F.col("class").isin(1, 4), phrase).otherwise(F.col("word"))
    written = F.when(F.col("class").isin(2, 4), F.concat("head", middle)).when(F.col("class") == 3, F.concat("head", F.array(F.lit("note")), middle, "status")).otherwise(F.concat("head", middle, "status"))
    doc = F.coalesce(F.col("o_custkey"), F.lit(0)) * 1000 + F.floor(F.col("o_orderkey") / ORDER_BLOCK)
    return rows.select(doc.alias("doc_id"), F.col("o_orderkey").alias("k"), F.col("o_orderkey").alias("entity_id"), "class", written.alias("tokens"), F.concat("head", "word", "status").alias("entity"))


def orders(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(entities, rules, documents): an entity for each order, which makes the largest dictionary of the given tables; a document lists
    the orders of a customer."""
    rows = _orders(spark, sf_dir)
    return rows.select("entity_id", F.col("entity").alias("tokens")), _rules(spark, ORDER_WORDS), _listed(rows)[0]


def orders_truth(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _listed(_orders(spark, sf_dir))[1]


def orders_sql(rules: bool = True, keep: str = "true") -> str:
    """`keep` says which orders are entities."""
    case = " ".join(f"WHEN '{a}' THEN {b.split()}" for a, b in ORDER_WORDS.items())
    return f"""
raw AS (SELECT o_orderkey, coalesce(o_custkey, 0) AS c, ['c' || coalesce(o_custkey, 0), strftime(o_orderdate, 'd%Y%m%d')] AS head, regexp_extract_all(lower(regexp_replace(coalesce(o_orderpriority, ''), '^[0-9]+', '')), '[\\p{{L}}\\p{{N}}]+') AS word,
  regexp_extract_all(lower(coalesce(o_orderstatus, '')), '[\\p{{L}}\\p{{N}}]+') AS status, CAST(o_orderkey % {CLASSES} AS INT) AS class FROM orders WHERE o_orderdate IS NOT NULL),
mid AS (SELECT *, CASE WHEN class IN (1, 4) THEN CASE array_to_string(word, ' ') {case} ELSE word END ELSE word END AS m FROM raw),
listed AS (SELECT c * 1000 + o_orderkey // {ORDER_BLOCK} AS doc_id, o_orderkey AS k, o_orderkey AS entity_id, class, CASE WHEN class IN (2, 4) THEN head || m WHEN class = 3 THEN head || ['note'] || m || status ELSE head || m || status END AS tokens FROM mid),{_LISTED_SQL}
entities AS (SELECT o_orderkey AS entity_id, head || word || status AS tokens FROM raw WHERE {keep.format('o_orderkey')}),
rules AS (SELECT * FROM ({_rules_sql(ORDER_WORDS)}) WHERE {str(rules).lower()}),
""" + REWRITE_SQL


def conversations(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(entities, rules, documents): turns as documents; the dictionary writes the first two of three opening tokens of system turns as one code."""
    t = table(spark, sf_dir, "conversations")
    docs = tokenize(t.select((F.col("conv_id") * 1000 + F.col("turn")).alias("doc_id"), "text"))
    first = t.where("role = 'system'").select("conv_id", F.slice(tokens(F.col("text")), 1, 3).alias("t")).where("size(t) = 3").groupBy("t").agg(F.min("conv_id").alias("entity_id"))
    code = F.array(F.concat(F.lit("cvx"), F.col("entity_id").cast("string")))
    return first.select("entity_id", F.concat(code, F.slice("t", 3, 1)).alias("tokens")), first.select(F.col("entity_id").alias("rule_id"), code.alias("lhs"), F.slice("t", 1, 2).alias("rhs")), docs


def conversations_truth(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every occurrence of the three opening tokens of a system turn."""
    t = table(spark, sf_dir, "conversations")
    first = t.where("role = 'system'").select("conv_id", F.slice(tokens(F.col("text")), 1, 3).alias("chunk")).where("size(chunk) = 3").groupBy("chunk").agg(F.min("conv_id").alias("entity_id"))
    at = _pieces(tokenize(t.select((F.col("conv_id") * 1000 + F.col("turn")).alias("doc_id"), "text")), 3)
    return at.join(first, "chunk").select("doc_id", "p", F.lit(3).alias("l"), "entity_id", F.lit(0).alias("class"))


def conversations_sql(rules: bool = True) -> str:
    return """
docs AS (SELECT conv_id * 1000 + turn AS doc_id, regexp_extract_all(lower(coalesce(text, '')), '[\\p{L}\\p{N}]+') AS tokens FROM conversations),
opening AS (SELECT t, min(conv_id) AS entity_id FROM (SELECT conv_id, regexp_extract_all(lower(text), '[\\p{L}\\p{N}]+')[1:3] AS t FROM conversations WHERE role = 'system') WHERE len(t) = 3 GROUP BY t),
entities AS (SELECT entity_id, ['cvx' || entity_id] || t[3:3] AS tokens FROM opening),
truth AS (SELECT doc_id, p, 3 AS l, entity_id, 0 AS class FROM (SELECT doc_id, tokens AS t, unnest(range(len(tokens))) AS p FROM docs) d JOIN (SELECT t AS c, entity_id FROM opening) o ON d.t[p + 1] = c[1] AND d.t[p + 1 : p + 3] = c),
rules AS (SELECT entity_id AS rule_id, ['cvx' || entity_id] AS lhs, t[1:2] AS rhs FROM opening WHERE """ + str(rules).lower() + """),
""" + REWRITE_SQL

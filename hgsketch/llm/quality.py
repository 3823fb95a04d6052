"""Quality rules: base counts, and the divergence of a document from its language, in DataFrame operations only.

For each document, the histogram of character classes and that of the language's common words, with one bin for all other
words, are compared with the language's references, which are the same histograms summed over all documents of that
language. The measure is the Jensen-Shannon distance (base 2, so 0 to 1). A text with too few characters or words is not
judged by them (minimum-length guards).

Nulls: a null text has no words and fails the word count; a null or unknown lang is compared with the pooled reference
of all such documents by character classes, and not by words. Empty texts have counts 0. Repeated rows each get a row.
Empty table: empty result. Other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .scratch import durable

WORD = r"[^\x20\x09-\x0D]+"
SPACE = r"[\x20\x09-\x0D]+"
SYMBOL = r"[#*$%&|<>]"
# Frequent function words of each language.
COMMON = {
    "de": ["auch", "das", "dem", "den", "der", "die", "ein", "eine", "ist", "mit", "und", "zu"],
    "en": ["a", "and", "for", "in", "is", "of", "on", "that", "the", "to", "was", "with"],
    "es": ["de", "el", "en", "es", "la", "las", "los", "por", "que", "se", "su", "un"],
    "fr": ["de", "des", "du", "est", "et", "la", "le", "les", "que", "qui", "un", "une"],
}
#: Classes of characters in the histogram; all others but white space count as small letters.
CLASSES = {"upper": r"\p{Lu}", "digit": r"[0-9]", "symbol": SYMBOL, "mark": r"[!\"'(),./:;=?@\[\]_`{}~^+-]"}
MIN_WORDS = 50
#: Guards and limits of the two comparisons.
MIN_CHARS, MAX_CHAR_DISTANCE = 200, 0.17
FIRST_CHAR_DISTANCE = 0.2
MIN_JUDGED, MAX_WORD_DISTANCE = 50, 0.35


def _times(array, value):
    return F.size(F.filter(array, lambda x: x == value))


def _sum(array):
    return F.aggregate(array, F.lit(0).cast("long"), lambda a, x: a + x)


def features(docs: DataFrame) -> DataFrame:
    """doc_id, lang (null if unknown), the base counts, and the two histograms of each document."""
    lang = F.when(F.col("lang").isin(*COMMON), F.col("lang"))
    d = docs.select("doc_id", lang.alias("lang"), F.coalesce("text", F.lit("")).alias("text"))
    d = d.select(
        "doc_id",
        "lang",
        "text",
        F.regexp_extract_all("text", F.lit(WORD), F.lit(0)).alias("words"),
        F.filter(F.split("text", "\n", -1), lambda x: x.rlike(WORD)).alias("lines"),
        F.length(F.regexp_replace("text", SPACE, "")).cast("long").alias("word_chars"),
        *[F.regexp_count("text", F.lit(p)).cast("long").alias(f"_{k}") for k, p in CLASSES.items()],
    )
    n = F.size("words")
    near = lambda i: F.xxhash64(F.get("words", i), F.get("words", i + 1), F.get("words", i + 2))
    known = sorted({w for ws in COMMON.values() for w in ws})
    d = d.select(
        "doc_id",
        "lang",
        n.cast("long").alias("n_words"),
        "word_chars",
        F.col("_symbol").alias("n_symbols"),
        (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"),
        F.when(n > 2, F.transform(F.sequence(F.lit(0), n - 3), near)).otherwise(F.array().cast("array<long>")).alias("grams"),
        F.filter(F.transform("words", F.lower), lambda w: w.isin(*known)).alias("common"),
        F.array(F.col("word_chars") - sum(F.col(f"_{k}") for k in CLASSES), *[F.col(f"_{k}") for k in CLASSES]).alias("chars"),
    )
    # a window's places, sorted by the window's hash, so that equal windows are neighbours
    d = d.withColumn("ordered", F.when(F.size(F.array_distinct("grams")) < F.size("grams"), F.sort_array(F.transform("grams", lambda g, i: F.struct(g.alias("g"), i.alias("p"))))))
    twin = lambda x, i: (x["g"] == F.get("ordered", i - 1)["g"]) | (x["g"] == F.get("ordered", i + 1)["g"])
    d = d.withColumn("places", F.sort_array(F.transform(F.filter("ordered", lambda x, i: F.coalesce(twin(x, i), F.coalesce(x["g"] == F.get("ordered", i - 1)["g"], x["g"] == F.get("ordered", i + 1)["g"], F.lit(False)))), lambda x: x["p"])))
    steps = F.transform("places", lambda p, i: F.coalesce(F.least(F.lit(3), p - F.get("places", i - 1)), F.lit(3)).cast("long"))
    listed = lambda ws: F.transform(F.array(*[F.lit(w) for w in ws]), lambda w: _times(F.col("common"), w).cast("long"))
    picked = F.lit(None).cast("array<long>")
    for k, ws in COMMON.items():
        picked = F.when(F.col("lang") == k, listed(ws)).otherwise(picked)
    picked = F.concat(picked, F.array(F.col("n_words") - _sum(picked)))
    return d.select("doc_id", "lang", "n_words", "word_chars", "n_symbols", "n_dup_lines", F.coalesce(_sum(steps), F.lit(0)).cast("long").alias("n_repeat_words"), "chars", picked.alias("counts"))


def references(rows: DataFrame) -> DataFrame:
    """One row per known language, and one of null lang, with the summed histograms over all documents."""
    n_chars, n_words = len(CLASSES) + 1, len(next(iter(COMMON.values()))) + 1
    sums = [F.sum(F.get("chars", F.lit(i))).alias(f"c{i}") for i in range(n_chars)]
    sums += [F.sum(F.get("counts", F.lit(i))).alias(f"w{i}") for i in range(n_words)]
    total = rows.groupBy("lang").agg(*sums)
    return total.select(F.coalesce("lang", F.lit("")).alias("ref_lang"), F.array(*[f"c{i}" for i in range(n_chars)]).alias("ref_chars"), F.array(*[f"w{i}" for i in range(n_words)]).alias("ref_counts"))


def js_distance(p, q):
    """Jensen-Shannon distance of two arrays of counts; null if either sums to 0."""
    p_sum, q_sum = _sum(p), _sum(q)

    def term(x, y):
        a, b = x / p_sum, y / q_sum
        m = (a + b) / 2
        part = lambda v: F.when(v > 0, v * F.log2(v / m)).otherwise(0.0)
        return (part(a) + part(b)) / 2

    total = F.aggregate(F.zip_with(p, q, term), F.lit(0.0), lambda s, x: s + x)
    return F.when((p_sum > 0) & (q_sum > 0), F.sqrt(F.greatest(total, F.lit(0.0))))


def compared(rows: DataFrame, refs: DataFrame) -> DataFrame:
    rows = rows.join(F.broadcast(refs), F.coalesce("lang", F.lit("")) == F.col("ref_lang"), "left")
    return rows.withColumns({"char_distance": js_distance(F.col("chars"), F.col("ref_chars")), "word_distance": js_distance(F.col("counts"), F.col("ref_counts"))})


def judged(docs: DataFrame) -> DataFrame:
    """The base counts, both distances and the verdict for each document.

    The references are summed twice: over all documents, then over those that are near the first references.
    """
    rows = durable(features(docs))
    near = compared(rows, references(rows)).filter((F.col("char_distance") <= FIRST_CHAR_DISTANCE) & (F.coalesce("word_distance", F.lit(0.0)) <= MAX_WORD_DISTANCE))
    rows = compared(rows, references(near.select(rows.columns)))
    strange = ((F.col("word_chars") >= MIN_CHARS) & (F.col("char_distance") > MAX_CHAR_DISTANCE)) | ((F.col("n_words") >= MIN_JUDGED) & (F.col("word_distance") > MAX_WORD_DISTANCE))
    failed = (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    return rows.withColumn("base_failed", failed).withColumn("kept", ~failed & ~F.coalesce(strange, F.lit(False)))


def query(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return judged(docs).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", F.round("char_distance", 4).alias("char_distance"), F.round("word_distance", 4).alias("word_distance"))


def sql() -> str:
    """The same in DuckDB's SQL, from the same fixed values."""
    quote = lambda x: x.replace("'", "''")
    classes = [f"len(regexp_extract_all(text, '{quote(p)}'))" for p in CLASSES.values()]
    listed = ", ".join(f"('{k}', {i + 1}, '{w}')" for k, ws in COMMON.items() for i, w in enumerate(ws))
    distances = """select h.doc_id, h.kind, sqrt(greatest(sum(case when p > 0 then p / ps / 2 * log2(p / ps / ((p / ps + q / qs) / 2)) else 0 end
      + case when q > 0 then q / qs / 2 * log2(q / qs / ((p / ps + q / qs) / 2)) else 0 end), 0)) as d
    from h join (select doc_id, kind, sum(p) as ps from h group by 1, 2) t using (doc_id, kind) join {0} f using (lang, kind, i) join (select lang, kind, sum(q) as qs from {0} group by 1, 2) u using (lang, kind)
    where ps > 0 and qs > 0 group by 1, 2"""
    wide = "select d.doc_id, c.d as char_distance, w.d as word_distance from documents d left join {0} c on c.doc_id = d.doc_id and c.kind = 'char' left join {0} w on w.doc_id = d.doc_id and w.kind = 'word'"
    return rf"""
with d as (
  select doc_id, case when lang in ({", ".join(f"'{k}'" for k in COMMON)}) then lang else '' end as lang, coalesce(text, '') as text from documents
), w as (
  select *, regexp_extract_all(text, '{WORD}') as ws, length(regexp_replace(text, '{SPACE}', '', 'g')) as word_chars,
         list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '{WORD}')) as ls, [{", ".join(classes)}] as cs from d
), g as (
  select doc_id, i, ws[i] || chr(10) || ws[i + 1] || chr(10) || ws[i + 2] as g from (select doc_id, ws, unnest(range(1, greatest(len(ws) - 1, 1))) as i from w)
), v as (
  select doc_id, count(distinct p) as n_repeat_words from (select doc_id, unnest([i, i + 1, i + 2]) as p from (select doc_id, i, count(*) over (partition by doc_id, g) as n from g) where n > 1) group by 1
), o(lang, i, word) as (values {listed}
), x as (
  select doc_id, lang, lower(word) as word, count(*) as n from (select doc_id, lang, unnest(ws) as word from w) group by all
), h as (
  select doc_id, lang, 'char' as kind, 0 as i, word_chars - list_sum(cs) as p from w
  union all select doc_id, lang, 'char', unnest(range(1, len(cs) + 1)), unnest(cs) from w
  union all select d.doc_id, d.lang, 'word', o.i, coalesce(x.n, 0) from d join o using (lang) left join x on x.doc_id = d.doc_id and x.word = o.word
  union all select w.doc_id, w.lang, 'word', 0, len(ws) - coalesce(k.n, 0) from w left join (select x.doc_id, sum(x.n) as n from x join o using (lang, word) group by 1) k on k.doc_id = w.doc_id where w.lang <> ''
), f1 as (
  select lang, kind, i, sum(p) as q from h group by 1, 2, 3
), d1 as ({distances.format("f1")}), n1 as ({wide.format("d1")}
), f2 as (
  select lang, kind, i, sum(p) as q from h join n1 using (doc_id) where char_distance <= {FIRST_CHAR_DISTANCE} and coalesce(word_distance, 0) <= {MAX_WORD_DISTANCE} group by 1, 2, 3
), d2 as ({distances.format("f2")}), n2 as ({wide.format("d2")}
), e as (
  select w.doc_id, len(ws) as n_words, word_chars, length(text) - length(translate(text, '#*$%&|<>', '')) as n_symbols, len(ls) - len(list_distinct(ls)) as n_dup_lines,
         coalesce(n_repeat_words, 0) as n_repeat_words, char_distance, word_distance
  from w left join v using (doc_id) left join n2 using (doc_id)
), b as (
  select *, n_words < {MIN_WORDS} or 100 * n_repeat_words > 50 * n_words as base_failed from e
)
select doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
       not base_failed and not coalesce((word_chars >= {MIN_CHARS} and char_distance > {MAX_CHAR_DISTANCE}) or (n_words >= {MIN_JUDGED} and word_distance > {MAX_WORD_DISTANCE}), false) as kept,
       round(char_distance, 4) as char_distance, round(word_distance, 4) as word_distance
from b
"""

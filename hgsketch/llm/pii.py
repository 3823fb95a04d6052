"""Personal data by patterns, and terms that disclose it by an information-theoretic measure.

Patterns find e-mail addresses, IP addresses, payment cards and phone numbers. Each value found, and each kind, is a
protected entity. All words of a text that holds an entity are terms, wherever they stand; corpus counts give the
pointwise mutual information of term and entity. A term's disclosure is that information as a share of the entity's own
information content: at GENERALISE or more the term is generalised in the texts that hold the entity, at REMOVE or more
it is removed. Pairs that are seen in fewer than SUPPORT distinct texts are not judged: in one or two texts every rare
word would disclose its neighbours. Against a kind as such only words are judged that stand in one of KIND_SHARE of its
texts: rarer ones meet it by chance.

Nulls: a null text counts as empty; a null doc_id stays null. Repeated rows each get a row; equal texts count once in
all counts of the measure. Texts are scanned whole. Empty table: empty result. Other columns, of any name, are left alone.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .scratch import durable, mapped, plain, release, small
from .words import slices, spans

LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
IP = re.compile(r"(?<![0-9])[0-9]+\.[0-9]+\.[0-9]+\.[0-9]+")
CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
DIGIT = re.compile(r"[0-9]")
WORD = re.compile(r"[^\x20\x09-\x0D]+")
KINDS = ["email", "ip", "card", "phone"]
GENERAL = {"email": "[EMAIL]", "ip": "[IP]", "card": "[CARD]", "phone": "[PHONE]"}

SUPPORT, KIND_SHARE = 3, 100
GENERALISE, REMOVE = 0.6, 0.9
#: Bits of the filter by which workers leave out words that are not sought; all that it lets through are joined exactly.
FILTER_BITS = 1 << 24
#: Terms that a worker counts before it hands the counts on.
HELD_TERMS = 1_000_000
#: Documents with findings whose spans (some hundred bytes each) are broadcast; more are joined by a shuffle.
SPAN_ROWS = 100_000

_LOWER = {c: c + 32 for c in range(65, 91)}
#: text is there only where something was found.
FOUND = "doc_id long, text_hash long, text string, kind array<int>, start array<long>, end array<long>, entity array<string>"
ARROW = pa.schema([("doc_id", pa.int64()), ("text_hash", pa.int64()), ("text", pa.string()), ("kind", pa.list_(pa.int32())), ("start", pa.list_(pa.int64())), ("end", pa.list_(pa.int64())), ("entity", pa.list_(pa.string()))])


def luhn(digits: str) -> bool:
    total = sum(int(d) for d in digits[::-2])
    return (total + sum(sum(divmod(2 * int(d), 10)) for d in digits[-2::-2])) % 10 == 0


def emails(text: str) -> Iterator[tuple[int, int]]:
    """Leftmost matches of a local part, @ and a domain with a dot, each found from its @ so that long runs cost no more."""
    done, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > done and text[start - 1] in LOCAL:
            start -= 1
        if start < at and (m := DOMAIN.match(text, at + 1)):
            yield start, m.end()
            done = m.end()
        at = text.find("@", max(at + 1, done))


def patterns(text: str) -> list[tuple[int, int, int]]:
    """(kind, start, end) by kind and start."""
    found = []
    if "@" in text:
        found += [(0, s, e) for s, e in emails(text)]
    if DIGIT.search(text):
        found += [(1, *m.span()) for m in IP.finditer(text) if all(len(p.lstrip("0")) < 4 and int(p) < 256 for p in m[0].split("."))]
        for m in CARD.finditer(text):
            digits = m[0].replace(" ", "").replace("-", "")
            if 16 <= len(digits) <= 19 and luhn(digits):
                found.append((2, *m.span()))
        if "+" in text:
            found += [(3, *m.span()) for m in PHONE.finditer(text) if 8 <= sum(c in "0123456789" for c in m[0]) <= 15]
    return found


def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in slices(batches):
        rows = []
        for text in batch.column("text").to_pylist():
            found = patterns(text or "")
            rows.append((text if found else None, [f[0] for f in found], [f[1] for f in found], [f[2] for f in found], [text[s:e].translate(_LOWER) for _, s, e in found]))
        columns = [pa.array([r[i] for r in rows], t) for i, t in enumerate(ARROW.types[2:])]
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("text_hash"), *columns], schema=ARROW)


def words_of(text: str, starts: list[int], ends: list[int]) -> tuple[np.ndarray, np.ndarray]:
    """Hashes and places (start, end) of the words that no finding touches."""
    hashes = spans(pa.array([text], pa.large_string()))[0]
    at = np.array([m.span() for m in WORD.finditer(text)], np.int64).reshape(-1, 2)
    free = np.ones(len(at), bool)
    for s, e in zip(starts, ends, strict=True):
        free[np.searchsorted(at[:, 1], s, "right") : np.searchsorted(at[:, 0], e, "left")] = False
    return hashes[free], at[free]


def passes(bits: np.ndarray, hashes: np.ndarray) -> np.ndarray:
    at = hashes % np.uint64(len(bits) * 64)
    return (bits[(at >> np.uint64(6)).astype(np.int64)] >> (at & np.uint64(63)) & np.uint64(1)).astype(bool)


def term_filter(terms: DataFrame, size: int = FILTER_BITS) -> np.ndarray:
    """A bit for each term (by its hash), in a table of size bits (64 at least), put together in the executors."""
    size = max(64, size // 64 * 64)
    place = F.expr(f"cast(cast(term as decimal(20,0)) + case when term < 0 then 18446744073709551616BD else 0BD end as decimal(20,0)) % {size}").cast("long")
    word = terms.select(place.alias("at")).groupBy((F.col("at") / 64).cast("long").alias("word")).agg(F.bit_or(F.expr("shiftleft(1L, cast(at % 64 as int))")).alias("bits"))
    out = np.zeros(size // 64, np.uint64)
    for at, bits in word.toLocalIterator():  # size / 64 rows at most
        out[at] = np.int64(bits).view(np.uint64)
    return out


def _counter(shared):
    """Counts, in each partition, the texts that hold each word that passes the filter."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def handed() -> pa.RecordBatch:
            terms, at = np.unique(np.concatenate(found or [np.empty(0, np.uint64)]), return_inverse=True)
            n = np.bincount(at, np.concatenate(shares or [np.empty(0)]), minlength=len(terms)).astype(float)  # numpy counts nothing in integers
            found.clear()
            shares.clear()
            return pa.RecordBatch.from_arrays([pa.array(terms.view(np.int64)), pa.array(n)], ["term", "n"])

        bits, found, shares = shared.value, [], []
        for batch in slices(batches):
            share = batch.column("share").to_numpy()
            hashes, heads = spans(batch.column("text").fill_null(""))
            hit = np.flatnonzero(passes(bits, hashes))
            doc = np.searchsorted(heads, hit, "right") - 1
            order = np.lexsort((hashes[hit], doc))
            doc, words = doc[order], hashes[hit][order]
            new = np.ones(len(doc), bool)
            new[1:] = (doc[1:] != doc[:-1]) | (words[1:] != words[:-1])
            found.append(words[new])
            shares.append(share[doc[new]])
            if sum(map(len, found)) > HELD_TERMS:
                yield handed()
        yield handed()

    return count


def shared_texts(docs: DataFrame) -> DataFrame:
    """text, share: one over the number of rows that have this text, so that the shares of equal texts sum to 1."""
    hashes = docs.select(F.xxhash64("text").alias("copy"))
    copies = durable(hashes.groupBy("copy").count().filter("count > 1"))
    rows = docs.select("text", F.xxhash64("text").alias("copy")).join(small(copies), "copy", "left")
    return rows.select("text", (F.lit(1.0) / F.coalesce("count", F.lit(1))).alias("share"))


def term_documents(docs: DataFrame, terms: DataFrame, bits: int = FILTER_BITS) -> DataFrame:
    """term, n_term: how many distinct texts hold each term, in one pass over docs. terms is durable."""
    shared = docs.sparkSession.sparkContext.broadcast(term_filter(terms, bits))
    counted = shared_texts(docs).mapInArrow(_counter(shared), "term long, n double").groupBy("term").agg(F.round(F.sum("n")).cast("long").alias("n_term"))
    counted = durable(counted.join(terms.select("term").distinct(), "term", "left_semi"))
    shared.destroy()
    return counted


def entity_names():
    """The entities of a row: each value with its kind, and each kind."""
    kind = lambda k: F.element_at(F.array(*[F.lit(x) for x in KINDS]), k + 1)
    values = F.transform(F.arrays_zip("kind", "entity"), lambda f: F.concat_ws(":", kind(f["kind"]), f["entity"]))
    return F.array_distinct(F.concat(values, F.transform("kind", kind)))


def holders(found: DataFrame, entities: DataFrame) -> DataFrame:
    """place, text_hash, text, start, end, ids: the texts that hold any of some entities (durable: id), with those ids."""
    each = found.filter("text is not null").select("place", F.explode(entity_names()).alias("entity")).select("place", F.xxhash64("entity").alias("id"))
    held = each.join(small(entities.select("id")), "id").groupBy("place").agg(F.collect_list("id").alias("ids"))
    return found.join(held, "place").select("place", "text_hash", "text", "start", "end", "ids")


def _pairs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Each entity of a text with each of its words, once."""
    for batch in slices(batches):
        ids, terms = [np.empty(0, np.int64)], [np.empty(0, np.int64)]
        for row in batch.select(["text", "start", "end", "ids"]).to_pylist():
            own = np.unique(words_of(row["text"], row["start"], row["end"])[0]).view(np.int64)
            ids.append(np.repeat(np.array(row["ids"], np.int64), len(own)))
            terms.append(np.tile(own, len(row["ids"])))
        yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in (ids, terms)], ["id", "term"])


def disclosures(docs: DataFrame, found: DataFrame, support: int = SUPPORT, least: float = GENERALISE, kind_share: int = KIND_SHARE) -> DataFrame:
    """entity, id, term, disclosure: the pairs at or above the limit. found is durable."""
    total = found.select("text_hash").distinct().count()
    each = found.filter("text is not null").select("text_hash", F.explode(entity_names()).alias("entity"))
    entities = durable(each.groupBy("entity").agg(F.countDistinct("text_hash").alias("n_entity")).filter(F.col("n_entity") >= support).select("entity", F.xxhash64("entity").alias("id"), "n_entity"))
    once = durable(found.filter("text is not null").groupBy("text_hash").agg(F.min("place").alias("place")).select("place"))
    texts = holders(found.join(small(once), "place", "left_semi"), entities)
    pairs = texts.mapInArrow(_pairs, "id long, term long").groupBy("id", "term").agg(F.count(F.lit(1)).alias("n_both")).filter(F.col("n_both") >= support)
    often = ~F.col("entity").isin(KINDS) | (F.col("n_both") * kind_share >= F.col("n_entity"))
    pairs = durable(pairs.join(small(entities), "id").filter(often))
    release(once)
    counts = term_documents(docs, durable(pairs.select("term").distinct()))
    known = pairs.join(counts, "term")
    information = F.log(F.lit(float(total)) / F.col("n_entity"))
    shared = F.log(F.col("n_both") * F.lit(float(total)) / (F.col("n_entity") * F.greatest("n_term", "n_both")))
    return known.select("entity", "id", "term", F.when(information > 0, F.least(shared / information, F.lit(1.0))).alias("disclosure")).filter(F.col("disclosure") >= least)


def found_in(docs: DataFrame) -> DataFrame:
    """A durable row for each document: the patterns' findings, and the text where there are any."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("text_hash"), "text").mapInArrow(scan, FOUND)
    return durable(rows.withColumn("place", F.monotonically_increasing_id()))


def _places(shared):
    """The words of a text that pass the filter, with each entity of the text."""

    def places(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bits = shared.value
        for batch in slices(batches):
            out = [[np.empty(0, np.int64)] for _ in range(5)]
            for row in batch.select(["place", "text", "start", "end", "ids"]).to_pylist():
                hashes, at = words_of(row["text"], row["start"], row["end"])
                hit = passes(bits, hashes)
                n, k = int(hit.sum()), len(row["ids"])
                columns = (np.full(n * k, row["place"]), np.repeat(np.array(row["ids"], np.int64), n), np.tile(hashes[hit].view(np.int64), k), np.tile(at[hit, 0], k), np.tile(at[hit, 1], k))
                for held, new in zip(out, columns, strict=True):
                    held.append(new)
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in out], ["place", "id", "term", "start", "end"])

    return places


def term_spans(docs: DataFrame, found: DataFrame) -> DataFrame:
    """place, terms: the terms to generalise or remove in each document, by start."""
    risky = durable(disclosures(docs, found).select("id", "term", "disclosure"))
    shared = docs.sparkSession.sparkContext.broadcast(term_filter(risky))
    texts = holders(found, durable(risky.select("id").distinct()))
    hit = texts.mapInArrow(_places(shared), "place long, id long, term long, start long, end long").join(small(risky), ["id", "term"])
    hit = durable(hit.groupBy("place", "start", "end").agg(F.max("disclosure").alias("d")))
    shared.destroy()
    action = F.when(F.col("d") >= REMOVE, "remove").otherwise("generalise").alias("action")
    return hit.groupBy("place").agg(F.sort_array(F.collect_list(F.struct("start", "end", action))).alias("terms"))


def all_spans(docs: DataFrame) -> DataFrame:
    """The findings of each document with the terms that the method adds."""
    found = found_in(docs)
    return found.drop("text").join(term_spans(docs, found), "place", "left")


def query(spark, sf_dir: str) -> DataFrame:
    rows = all_spans(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    name = lambda k: F.element_at(F.array(*[F.lit(x) for x in KINDS]), k + 1)
    base = F.transform(F.arrays_zip("kind", "start", "end"), lambda f: F.concat_ws(":", name(f["kind"]), f["start"], f["end"]))
    terms = F.transform("terms", lambda t: F.concat_ws(":", F.lit("term"), t["start"], t["end"]))
    count = lambda k: F.size(F.filter("kind", lambda x: x == k)).cast("long")
    rows = rows.withColumns({"base": F.concat_ws(",", base), "terms": F.concat_ws(",", terms)})
    return rows.select("doc_id", *[count(i).alias(f"n_{k}") for i, k in enumerate(KINDS)], F.sha2("base", 256).alias("base_sha256"), F.concat_ws(",", F.nullif("base", F.lit("")), F.nullif("terms", F.lit(""))).alias("spans"))


def sanitiser(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Replaces the findings and terms of each text. Overlapping spans are replaced together, by the first."""
    for batch in slices(batches):
        own = batch.num_columns - 4
        out = []
        for text, kinds, starts, ends, terms in zip(batch.column("text").to_pylist(), *[batch.column(own + i).to_pylist() for i in range(4)], strict=True):
            spans_ = [(s, e, GENERAL[KINDS[k]]) for k, s, e in zip(kinds or [], starts or [], ends or [], strict=True)]
            spans_ += [(t["start"], t["end"], "" if t["action"] == "remove" else "[TERM]") for t in terms or []]
            parts, done = [], 0
            for s, e, by in sorted(spans_):
                if s >= done:
                    parts += [text[done:s], by]
                done = max(done, e)
            out.append(text if not spans_ else "".join([*parts, text[done:]]))
        i = batch.schema.get_field_index("text")
        yield batch.set_column(i, "text", pa.array(out, batch.schema.field("text").type)).select(range(own))


def sanitised(docs: DataFrame) -> DataFrame:
    """docs with personal data replaced in text; all other columns as they are, whatever their names.

    Only texts with findings go through Python. They are matched by doc_id and a hash of the text, so that rows that
    repeat an id with other texts keep their own findings.
    """
    names, own = docs.columns, ["__kind", "__start", "__end", "__terms"]
    found = found_in(docs)
    rows = found.filter(F.size("kind") > 0).drop("text").join(term_spans(docs, found), "place", "left")
    rows = rows.select(F.col("doc_id").alias("__doc"), F.col("text_hash").alias("__hash"), *[F.col(c[2:]).alias(c) for c in own])
    rows = durable(rows.dropDuplicates(["__doc", "__hash"]))
    joined = docs.join(small(rows, SPAN_ROWS), F.col("doc_id").eqNullSafe(F.col("__doc")) & (F.xxhash64("text") == F.col("__hash")), "left")
    kept = plain(names)
    hit = joined.filter("__kind is not null").select(*kept, *own)
    return joined.filter("__kind is null").select(*kept).unionByName(mapped(hit, sanitiser, len(own)))

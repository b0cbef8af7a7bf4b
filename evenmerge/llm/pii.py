"""PII by patterns and information-theoretic sanitisation.

Patterns find protected entities (email, ip, card, phone).  The method then asks
which terms give an entity away: over the corpus, how strongly does seeing the
term beside the entity reveal it?  With a context being one document,

    revealed(t; e) = log(N p(t with e) / (p(t) p(e))) / log(1 / p(e)),

the pointwise mutual information of term and entity as a share of the entity's
own information.  A term of at least ``SUPPORT`` different contexts of an entity
is removed where the share reaches ``REMOVE`` and generalised to a class where
it reaches ``GENERALISE``, at every place in every document, also in those that
do not hold the entity.  Contexts are distinct texts, so copies of one document
are one context; terms, entities, pairs and the total are all counted in them.

Three passes read the texts.  The first finds spans and, of documents with
entities, all terms; only entities of ``SUPPORT`` distinct texts are paired with
terms.  The second counts the texts of each term, pre-aggregated map-side.  The
third marks.  The hashes of repeated texts and the disclosing terms are broadcast
up to ``REPEATED`` and ``TERMS`` rows; beyond, both meet the texts in shuffle
joins.

Defined cases: null text is empty text, it has no span; repeated rows are
judged each and count as one context; null ids are values like others; extra
columns are ignored or kept; empty tables give no rows.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from evenmerge.llm.common import stage_table, with_row

KINDS = ("email", "ip", "card", "phone")
SUPPORT = 3
GENERALISE = 0.9
REMOVE = 1.0 - 1e-9
#: Hashes of repeated texts, and disclosing terms, that are broadcast at most.
REPEATED = 2_000_000
TERMS = 200_000

# The patterns of the task, with guards that only spare futile starts.
_LOCAL_CHARS = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_IP = re.compile(r"(?<![0-9])[0-9]+\.[0-9]+\.[0-9]+\.[0-9]+")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_WORD = re.compile(r"\w+")
_DIGITS = re.compile(r"[^0-9]")


def _emails(text: str) -> Iterator[tuple[int, int]]:
    """Leftmost non-overlapping matches, found from each @; linear in the text."""
    done, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > done and text[start - 1] in _LOCAL_CHARS:
            start -= 1
        m = _DOMAIN.match(text, at) if start < at else None
        if m:
            yield start, m.end()
            done = m.end()
            at = text.find("@", done)
        else:
            at = text.find("@", at + 1)


def luhn(digits: str) -> bool:
    total = 0
    for k, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        if k % 2:
            d = d * 2 - 9 if d > 4 else d * 2
        total += d
    return total % 10 == 0


def base_spans(text: str) -> list[tuple[int, int, str]]:
    """(start, end, kind) of the pattern spans by start, then kind as listed."""
    out = []
    if "@" in text:
        out += [(s, e, "email") for s, e in _emails(text)]
    for m in _IP.finditer(text):
        if all(len(p) <= 3 and int(p or 0) <= 255 for p in (x.lstrip("0") for x in m.group().split("."))):
            out.append((m.start(), m.end(), "ip"))
    for m in _CARD.finditer(text):
        if m.end() - m.start() >= 12:
            digits = _DIGITS.sub("", m.group())
            if 12 <= len(digits) <= 19 and luhn(digits):
                out.append((m.start(), m.end(), "card"))
    if "+" in text:
        for m in _PHONE.finditer(text):
            if 9 <= len(_DIGITS.sub("", m.group())) <= 15:
                out.append((m.start(), m.end(), "phone"))
    out.sort(key=lambda s: (s[0], KINDS.index(s[2])))
    return out


def joined(spans: list[tuple[int, int, str]]) -> str:
    return ",".join(f"{kind}:{start}:{end}" for start, end, kind in spans)


def _terms(text: str, spans: list[tuple[int, int, str]]) -> list[tuple[int, int, str]]:
    """Word spans outside the pattern spans."""
    out, k = [], 0
    merged: list[list[int]] = []
    for s, e, _ in spans:
        if merged and s < merged[-1][1]:
            merged[-1][1] = max(e, merged[-1][1])
        else:
            merged.append([s, e])
    for m in _WORD.finditer(text):
        while k < len(merged) and merged[k][1] <= m.start():
            k += 1
        if k == len(merged) or m.end() <= merged[k][0]:
            out.append((m.start(), m.end(), m.group().lower()))
    return out


def entities(text: str, spans: list[tuple[int, int, str]]) -> list[str]:
    """Distinct entities of the spans, each in one form."""
    return sorted({f"{kind}:{_DIGITS.sub('', text[s:e]) if kind in ('card', 'phone') else text[s:e].lower()}" for s, e, kind in spans})


def scan(docs: DataFrame) -> DataFrame:
    """h (text hash), es (entities) and terms of the documents with spans."""

    def find(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            hashes, named, terms = [], [], []
            for h, text in zip(batch["h"], batch["text"], strict=True):
                spans = base_spans(text or "")
                if spans:
                    hashes.append(h)
                    named.append(entities(text, spans))
                    terms.append(list(dict.fromkeys(w for _, _, w in _terms(text, spans))))
            yield pd.DataFrame({"h": pd.Series(hashes, dtype="int64"), "es": pd.Series(named, dtype=object), "terms": pd.Series(terms, dtype=object)})

    return docs.select(_text_hash().alias("h"), F.col("text").cast("string").alias("text")).mapInPandas(find, "h bigint, es array<string>, terms array<string>")


def _text_hash() -> Column:
    return F.xxhash64(F.coalesce(F.col("text").cast("string"), F.lit("")))


def text_copies(docs: DataFrame) -> DataFrame:
    """(h, copies) of every distinct text."""
    return docs.select(_text_hash().alias("h")).groupBy("h").agg(F.count(F.lit(1)).alias("copies"))


def term_texts(docs: DataFrame, copies: DataFrame) -> DataFrame:
    """(t, n): distinct texts that hold each term; summed within batches before the shuffle.

    A row counts as 1 / copies of its text, so the copies of a text sum up to one.
    """

    def count(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            seen: Counter[str] = Counter()
            for text, copies in zip(batch["text"], batch["copies"], strict=True):
                if text:
                    words = {w.lower() for w in set(_WORD.findall(text))}
                    if copies == 1:
                        seen.update(words)
                    else:
                        for w in words:
                            seen[w] += 1 / copies
                if len(seen) > 400_000:
                    yield pd.DataFrame({"t": list(seen), "n": [float(n) for n in seen.values()]})
                    seen.clear()
            if seen:
                yield pd.DataFrame({"t": list(seen), "n": [float(n) for n in seen.values()]})

    rows = docs.select(F.col("text").cast("string").alias("text"), _text_hash().alias("h"))
    many = copies.where(F.col("copies") > 1).withColumnRenamed("h", "of")
    if many.count() <= REPEATED:  # one hash a repeated text; the texts are not shuffled
        many = F.broadcast(many)
    weighed = rows.join(many, F.col("h") == F.col("of"), "left").select("text", F.coalesce("copies", F.lit(1)).alias("copies"))
    return weighed.mapInPandas(count, "t string, n double").groupBy("t").agg(F.round(F.sum("n")).cast("bigint").alias("n"))


def contexts(found: DataFrame, support: int = SUPPORT) -> DataFrame:
    """(h, es, terms) of each distinct text, es being its entities of at least ``support`` distinct texts, and n_e of each."""
    held = found.select("h", F.explode("es").alias("e")).distinct()
    often = held.groupBy("e").agg(F.count(F.lit(1)).alias("n_e")).where(F.col("n_e") >= support)
    named = held.join(often, "e").groupBy("h").agg(F.collect_list(F.struct("e", "n_e")).alias("es"))
    return found.select("h", "terms").dropDuplicates(["h"]).join(named, "h")


def disclosures(texts: DataFrame, docs: DataFrame, support: int = SUPPORT, generalise: float = GENERALISE) -> DataFrame:
    """(e, t, share) of the terms that give an entity away."""
    pairs = texts.select("terms", F.explode("es").alias("x")).select("x.e", "x.n_e", F.explode("terms").alias("t"))
    pair = pairs.groupBy("e", "t").agg(F.count(F.lit(1)).alias("both"), F.first("n_e").alias("n_e")).where(F.col("both") >= support)
    pair = stage_table(pair, "pii-pairs")
    # terms, entities, both and all are counted in distinct texts
    copies = stage_table(text_copies(docs), "pii-copies")
    total = copies.count()
    n_t = pair.select("t").distinct().join(term_texts(docs, copies), "t")
    joint = F.log(F.lit(float(max(total, 1))) * F.col("both") / (F.greatest("n", "both") * F.col("n_e")))
    own = F.log(F.lit(float(max(total, 2))) / F.col("n_e"))
    return pair.join(n_t, "t").select("e", "t", F.when(own > 0, joint / own).otherwise(F.lit(0.0)).alias("share")).where(F.col("share") >= generalise)


def marked_terms(docs: DataFrame, support: int = SUPPORT, generalise: float = GENERALISE, remove: float = REMOVE) -> DataFrame:
    """(t, k): the disclosing terms, k being what becomes of them, by the entity they reveal most."""
    texts = stage_table(contexts(stage_table(scan(docs), "pii-found"), support), "pii-texts")
    given = disclosures(texts, docs, support, generalise).groupBy("t").agg(F.max("share").alias("share"))
    return stage_table(given.select("t", F.when(F.col("share") >= remove, F.lit("removed")).otherwise(F.lit("term")).alias("k")), "pii-terms")


def all_spans(text: str, kinds: dict[str, str]) -> tuple[list[tuple[int, int, str]], list[tuple[int, int, str]]]:
    """(pattern spans, spans of the terms in ``kinds`` outside them) of a text."""
    spans = base_spans(text)
    if not kinds or not any(w.lower() in kinds for w in set(_WORD.findall(text))):
        return spans, []
    return spans, [(s, e, kinds[w]) for s, e, w in _terms(text, spans) if w in kinds]


_ORDER = {k: i for i, k in enumerate((*KINDS, "term", "removed"))}


def _listed(base: list[tuple[int, int, str]], added: list[tuple[int, int, str]]) -> str:
    return joined(sorted(base + added, key=lambda s: (s[0], _ORDER[s[2]], s[1])))


def _with_kinds(docs: DataFrame, marks: DataFrame) -> tuple[DataFrame, dict[str, str] | None]:
    """(docs with column ``_kinds``: disclosing terms of the row, or the terms themselves if few enough for every task)."""
    if marks.count() <= TERMS:
        return docs.withColumn("_kinds", F.lit(None).cast("map<string,string>")), {r["t"]: r["k"] for r in marks.collect()}

    def words(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            held = [(r, w) for r, text in zip(batch["_rid"], batch["text"], strict=True) if text for w in {w.lower() for w in set(_WORD.findall(text))}]
            yield pd.DataFrame(held, columns=["_rid", "t"]).astype({"_rid": "int64"})

    rows = with_row(docs, "pii-rows", "_rid")
    met = rows.select("_rid", F.col("text").cast("string").alias("text")).mapInPandas(words, "_rid bigint, t string").join(marks, "t")
    kinds = met.groupBy("_rid").agg(F.map_from_entries(F.collect_list(F.struct("t", "k"))).alias("_kinds"))
    return rows.join(kinds, "_rid", "left").drop("_rid"), None


def spans(docs: DataFrame, support: int = SUPPORT, generalise: float = GENERALISE, remove: float = REMOVE) -> DataFrame:
    """doc_id, base and spans (joined), n_email .. n_phone, n_spans, added: the method's spans as array of (s, z, k)."""
    marks = marked_terms(docs, support, generalise, remove)
    rows, few = _with_kinds(docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text").cast("string").alias("text")), marks)
    shared = docs.sparkSession.sparkContext.broadcast(few)

    def mark(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        names = [f"n_{k}" for k in KINDS]
        for batch in batches:
            out = []
            for text, kinds in zip(batch["text"], batch["_kinds"], strict=True):
                base, added = all_spans(text or "", shared.value if shared.value is not None else dict(kinds if kinds is not None else ()))
                tally = Counter(k for _, _, k in base)
                out.append((joined(base), _listed(base, added), *[tally[k] for k in KINDS], len(base) + len(added), [{"s": s, "z": e, "k": k} for s, e, k in added] or None))
            frame = pd.DataFrame(out, columns=["base", "spans", *names, "n_spans", "added"]).astype({n: "int64" for n in [*names, "n_spans"]})
            frame.insert(0, "doc_id", batch["doc_id"].to_numpy())
            yield frame

    schema = "doc_id bigint, base string, spans string, n_email bigint, n_ip bigint, n_card bigint, n_phone bigint, n_spans bigint, added array<struct<s:int,z:int,k:string>>"
    return rows.mapInPandas(mark, schema)


def generalised(word: str) -> str:
    """Class that stands for a generalised term."""
    if any(c.isdigit() for c in word):
        return "[NUMBER]" if word.isdigit() else "[CODE]"
    return "[NAME]" if word[:1].isupper() else "[WORD]"


def sanitise(text: str, base: list[tuple[int, int, str]], added: list[tuple[int, int, str]]) -> str:
    """Text with pattern spans replaced by their kind, generalised terms by their class, removed ones taken out."""
    out, at = [], 0
    for s, e, k in sorted(base + added, key=lambda r: (r[0], -r[1])):
        if s >= at:
            out.append(text[at:s])
            out.append("" if k == "removed" else generalised(text[s:e]) if k == "term" else f"[{k.upper()}]")
        at = max(at, e)
    return "".join(out) + text[at:]


def op4_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Personal data of every document."""
    found = spans(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return found.select("doc_id", "n_email", "n_ip", "n_card", "n_phone", F.sha2("base", 256).alias("base_sha256"), "spans", "n_spans")


def clean(docs: DataFrame) -> DataFrame:
    """The documents with sanitised texts; all other columns as they are."""
    columns = docs.columns
    packed = docs.select(F.struct(*[F.col(f"`{c}`") for c in columns]).alias("row"), F.col("text").cast("string").alias("text"))
    rows, few = _with_kinds(packed, marked_terms(docs))
    shared = docs.sparkSession.sparkContext.broadcast(few)

    @F.pandas_udf("string")
    def cleaned(texts: pd.Series, kinds: pd.Series) -> pd.Series:
        held = shared.value
        return pd.Series([t and sanitise(t, *all_spans(t, held if held is not None else dict(k if k is not None else ()))) for t, k in zip(texts, kinds, strict=True)], dtype=object)

    return rows.select(*[cleaned("text", "_kinds").alias("text") if c == "text" else F.col("row")[c].alias(c) for c in columns])

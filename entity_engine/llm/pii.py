"""Personal data: fixed patterns, and terms that give the protected values away.

Around each value found (a protected entity) the words of a window are its context. Over the whole corpus
a term reveals an entity when seeing the term nearly settles that the entity is near: its pointwise mutual
information comes close to the entity's own information content. Frequencies are those of documents, with or
without values; few different contexts draw the estimate towards chance. A term beyond the threshold is generalised
to the class of all words that begin alike, wherever it stands in a document with the entity; it is removed
where it is among the strongest, or where its class would give the entity away too.
"""

from __future__ import annotations

import hashlib
import re
from bisect import bisect_left, bisect_right
from collections.abc import Iterator

import numpy as np
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from entity_engine.llm.common import ROW, Vocabulary, added, grown, has_letter, load, map_texts, packed, schema_of, strings, unpacked
from entity_engine.sources.tables import materialize

KINDS = ("email", "ip", "card", "phone")
#: Words on each side of a value that are its context.
CONTEXT = 8
#: Share of an entity's information (PMI / information content) from which a term is generalised, and removed.
GENERALISE, REMOVE = 0.8, 0.95
#: Different contexts that chance counts for when a term's share of an entity is estimated.
PRIOR = 1.0
#: Terms that a task counts before it hands them on (16 bytes each), and before it adds up those of the last texts.
COUNTED, FRESH = 2_000_000, 200_000

_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_DIGIT = re.compile(r"[0-9]")
_WORD = re.compile(r"[^\x20\x09-\x0D]+")


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = int(c) * (1 + i % 2)
        total += d - 9 if d > 9 else d
    return total % 10 == 0


def _emails(text: str) -> Iterator[tuple[int, int]]:
    """By the '@' signs: the local part is what stands unbroken before it, so a long run is passed once."""
    done = scanned = 0
    while (at := text.find("@", scanned)) >= 0:
        start = at
        while start > done and text[start - 1] in _LOCAL:
            start -= 1
        scanned = at + 1
        if start < at and (m := _DOMAIN.match(text, at + 1)):
            yield start, m.end()
            done = scanned = m.end()


def find(text: str) -> list[tuple[int, int, int]]:
    """(start, kind's place in KINDS, end) in code points, by start, then kind."""
    found = []
    if "@" in text:
        found += [(a, 0, b) for a, b in _emails(text)]
    if _DIGIT.search(text):
        if "." in text:
            found += [(m.start(), 1, m.end()) for m in _IP.finditer(text) if all(int(x[-4:]) <= 255 and not x[:-4].strip("0") for x in m[0].split("."))]
        for m in _CARD.finditer(text):
            if m.end() - m.start() >= 12 and 12 <= len(digits := m[0].replace(" ", "").replace("-", "")) <= 19 and luhn(digits):
                found.append((m.start(), 2, m.end()))
        if "+" in text:
            found += [(m.start(), 3, m.end()) for m in _PHONE.finditer(text) if 9 <= len(_DIGIT.findall(m[0])) <= 15]
    found.sort()
    return found


def term_of(word: str) -> str:
    """A word as a term: lower case, without marks at its ends; '' if no letter is left."""
    word = word.lower().strip("\"'.,;:!?()[]{}<>|*#$%&-_/\\")
    return word if has_letter(word) else ""


def words_of(text: str, spans: list[tuple[int, int, int]]) -> list[tuple[str, int, int]]:
    """(term, start, end) of each word; '' for one without letters and for one that a span touches."""
    out, i, reach = [], 0, -1
    for m in _WORD.finditer(text):
        a, b = m.span()
        while i < len(spans) and spans[i][0] < b:
            reach = max(reach, spans[i][2])
            i += 1
        out.append(("" if reach > a else term_of(m[0]), a, b))
    return out


def contexts(text: str, spans: list[tuple[int, int, int]], words: list[tuple[str, int, int]], width: int = CONTEXT) -> Iterator[tuple[str, str, str]]:
    """(entity, context's digest, term) around each span; a term is '' where the context has none."""
    starts, ends = [w[1] for w in words], [w[2] for w in words]
    for start, kind, end in spans:
        left, right = bisect_right(ends, start), bisect_left(starts, end)
        near = (*words[max(0, left - width) : left], *words[right : right + width])
        entity = f"{KINDS[kind]}:{text[start:end].lower()}"
        digest = hashlib.md5(" ".join(text[a:b] for _, a, b in near).encode("utf-8", "replace")).hexdigest()[:16]
        for term in {w[0] for w in near} or {""}:
            yield entity, digest, term


BASE = "doc_id bigint, n_email bigint, n_ip bigint, n_card bigint, n_phone bigint, base array<string>"


def base_rows(docs: DataFrame, keep: tuple = ()) -> DataFrame:
    """doc_id, the counts and ``base`` (kind:start:end strings) of each document; for those with values also the text,
    its ``terms`` and the ``context`` structs."""

    def run(batches) -> Iterator[dict]:
        for batch in batches:
            texts = strings(batch.column(1))
            found = [find(t) for t in texts]
            out = {c: batch.column(c) for c in ("doc_id", "row", *keep)}
            out |= {f"n_{k}": [sum(s[1] == i for s in f) for f in found] for i, k in enumerate(KINDS)}
            out["base"] = [[f"{KINDS[k]}:{a}:{b}" for a, k, b in f] for f in found]
            out |= {"found_in": [], "terms": [], "context": []}
            for text, f in zip(texts, found, strict=True):
                words = words_of(text, f) if f else []
                out["found_in"].append(text if f else None)
                out["terms"].append(sorted({w[0] for w in words} - {""}))
                out["context"].append([dict(zip(("entity", "digest", "term"), c, strict=True)) for c in sorted(set(contexts(text, f, words)))])
            yield out

    schema = schema_of(f"{BASE}, row bigint, found_in string, terms array<string>, context array<struct<entity:string,digest:string,term:string>>", docs, keep)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), F.monotonically_increasing_id().alias("row"), *keep)
    return map_texts(rows, run, schema)


def class_of(term: str) -> str:
    """What a generalised term keeps: how it begins."""
    return term[:1]


class Terms(Vocabulary):
    """Digests of a token's term and of the term's class, as Spark's xxhash64 gives them; 0 for no term."""

    def clear(self) -> None:
        super().clear()
        self.digests = np.zeros((0, 2), np.int64)

    def learn(self, tokens: list[str]) -> None:
        terms = [term_of(t) for t in tokens]
        digests = np.array([(digest(t), digest("\0" + class_of(t))) if t else (0, 0) for t in terms], np.int64).reshape(-1, 2)
        self.known.update(zip(tokens, range(len(self.digests), len(self.digests) + len(tokens)), strict=True))
        self.digests = grown(self.digests, digests)


def digest(text: str) -> int:
    import xxhash

    h = xxhash.xxh64_intdigest(text.encode("utf-8", "surrogatepass"), seed=42)
    return h - (1 << 64) if h >> 63 else h


def item_counts(docs: DataFrame) -> DataFrame:
    """(item, n_item): the documents that hold each term and each class, by digest, over all documents. A task adds up its own
    before the shuffle."""

    def run(batches) -> Iterator[dict]:
        terms, held, fresh, size = Terms(), None, [], 0
        for batch in batches:
            split = pc.ascii_split_whitespace(pc.fill_null(batch.column(1), ""))
            for rows in terms.rows(split):
                fresh.append(np.unique(terms.digests[rows]))
                size += len(fresh[-1])
            if size >= FRESH:
                held, fresh, size = added(held, *np.unique(np.concatenate(fresh), return_counts=True)), [], 0
                if len(held[0]) >= COUNTED:
                    yield {"item": held[0], "n": held[1]}
                    held = None
        if fresh:
            held = added(held, *np.unique(np.concatenate(fresh), return_counts=True))
        if held is not None:
            yield {"item": held[0], "n": held[1]}

    rows = map_texts(docs.select(F.lit(0).alias("x"), F.col("text").cast("string").alias("text")), run, "item bigint, n bigint")
    return rows.filter("item <> 0").groupBy("item").agg(F.sum("n").alias("n_item"))


def revealing_terms(docs: DataFrame, rows: DataFrame, prior: float = PRIOR, least: float = GENERALISE, remove: float = REMOVE) -> DataFrame:
    """(entity, term, disclosure, kind): terms that reveal an entity, from all documents (``rows`` being their base_rows).

    disclosure is PMI(item; entity) over the entity's information content, at most 1; an item is a term or a class. Its share of an
    entity is n_both / n_item documents, drawn towards the entity's own share as if ``prior`` contexts had shown just that;
    copies of a context are no further evidence. kind is ``removed`` for a term whose disclosure reaches ``remove``, or
    whose class has ``least`` or more itself, else ``term``. Hot entities and terms are added up in each task before the shuffle.
    """
    valued = rows.filter(F.size("context") > 0)
    klass = F.concat(F.lit("\0"), F.substring("term", 1, 1))
    each = valued.select("row", F.explode("context").alias("c")).select("row", "c.*").filter("term <> ''")
    each = each.select("row", "entity", "digest", F.col("term").alias("item")).unionByName(each.select("row", "entity", "digest", klass.alias("item")))
    both = each.select("row", "entity", "item").distinct().groupBy("entity", "item").agg(F.count(F.lit(1)).alias("n_both"))
    apart = each.select("entity", "digest", "item").distinct().groupBy("entity", "item").agg(F.count(F.lit(1)).alias("contexts"))
    entity = valued.select(F.explode(F.array_distinct("context.entity")).alias("entity")).groupBy("entity").agg(F.count(F.lit(1)).alias("n_entity"))
    total = F.lit(float(max(1, rows.count())))
    counts = item_counts(docs).withColumnRenamed("item", "digest")
    joined = both.join(apart, ["entity", "item"]).join(entity, "entity").withColumn("digest", F.xxhash64("item")).join(counts, "digest")
    chance = F.col("n_entity") / total
    share = (F.col("contexts") * F.col("n_both") / F.col("n_item") + prior * chance) / (F.col("contexts") + prior)
    found = joined.select("entity", "item", F.when(chance < 1, F.log(share / chance) / -F.log(chance)).otherwise(0.0).alias("disclosure"))
    found = materialize(found.filter(F.col("disclosure") >= least), "terms")
    wide = found.filter(F.startswith("item", F.lit("\0"))).select("entity", F.col("item").alias("class"), F.lit(True).alias("wide"))
    terms = found.filter(~F.startswith("item", F.lit("\0"))).withColumnRenamed("item", "term").withColumn("class", klass).join(wide, ["entity", "class"], "left")
    kind = F.when((F.col("disclosure") >= remove) | F.coalesce("wide", F.lit(False)), "removed").otherwise("term")
    return terms.select("entity", "term", "disclosure", kind.alias("kind"))


def placed_terms(text: str, base: list[str], marks: dict[str, str]) -> list[str]:
    """``base`` and the places of the terms in ``marks`` (term -> kind), all through the text, by start, then kind."""
    found = [(int(a), KINDS.index(k), int(b)) for k, a, b in (s.split(":") for s in base)]
    kinds = (*KINDS, "term", "removed")
    added = [(a, kinds.index(marks[t]), b) for t, a, b in words_of(text, found) if t in marks]
    return [f"{kinds[k]}:{a}:{b}" for a, k, b in sorted(found + added)]


def spans(docs: DataFrame, keep: tuple = (), clean: bool = False, prior: float = PRIOR, generalise: float = GENERALISE, remove: float = REMOVE) -> DataFrame:
    """doc_id, counts, ``base`` and ``spans`` (base and ``term`` / ``removed`` ones, kind:start:end by start, then kind).

    ``docs`` has doc_id and text; other columns are ignored unless named in ``keep``. Null and empty texts have no
    spans. Repeated rows are each kept. An empty table gives an empty result. With ``clean`` rows with spans
    also have ``sanitised``, their text with the spans replaced (null for the others).
    """
    rows = materialize(base_rows(docs, keep), "pii")
    names = ("doc_id", *[f"n_{k}" for k in KINDS], "base", *keep)
    terms = materialize(revealing_terms(docs, rows, prior, generalise, remove), "terms")
    valued = rows.filter(F.size("base") > 0)
    # by the terms a document holds, not by its entities: one entity's terms do not meet all its documents
    held = valued.select("row", F.array_distinct("context.entity").alias("entities"), F.explode("terms").alias("term"))
    placed = held.join(terms, "term").filter(F.array_contains("entities", F.col("entity"))).groupBy("row", "term").agg(F.min("kind").alias("kind"))  # removed before term
    marks = placed.groupBy("row").agg(F.collect_list(F.struct("term", "kind")).alias("marks"))

    def run(batches) -> Iterator[dict]:
        for batch in batches:
            texts, base, marked = (batch.column(c).to_pylist() for c in ("found_in", "base", "marks"))
            out = {c: batch.column(c) for c in names}
            out["spans"] = [placed_terms(t, b, {m["term"]: m["kind"] for m in ms}) if ms else b for t, b, ms in zip(texts, base, marked, strict=True)]
            if clean:
                out["sanitised"] = [replaced(t, s) for t, s in zip(texts, out["spans"], strict=True)]
            yield out

    # only rows with values can have terms: the others, nearly all, are not shuffled
    valued = valued.join(marks, "row", "left").select("doc_id", "found_in", *[c for c in names if c != "doc_id"], "marks")
    valued = map_texts(valued, run, schema_of("spans array<string>" + ", sanitised string" * clean, valued, names))
    return valued.unionByName(rows.filter(F.size("base") == 0).select(*names, F.col("base").alias("spans"), *[F.lit(None).cast("string").alias("sanitised")] * clean))


#: What stands for a value in a sanitised text. A generalised term keeps its class, a removed one leaves nothing.
MARKS = {"email": "<EMAIL>", "ip": "<IP>", "card": "<CARD>", "phone": "<PHONE>", "removed": ""}


def generalised(word: str) -> str:
    """A word brought down to its class, in its own case: its first character (that of its term) and a sign of omission."""
    term = term_of(word)
    at = word.lower().find(term) if term else -1
    return f"{word[at]}…" if 0 <= at < len(word) else "…"


def replaced(text: str | None, found: list[str]) -> str | None:
    """The text with each span's mark in its place; of overlapping spans the union takes the first one's mark."""
    if not text or not found:
        return text
    out, at = [], 0
    for kind, start, end in ((k, int(a), int(b)) for k, a, b in (s.split(":") for s in found)):
        if start >= at:
            out += [text[at:start], MARKS[kind] if kind in MARKS else generalised(text[start:end])]
        at = max(at, end)
    return "".join([*out, text[at:]])


def sanitise(docs: DataFrame, **options) -> DataFrame:
    """``docs`` with its text sanitised (and n_chars, if there is one, following); other columns stay as they are."""
    found = spans(packed(docs), keep=(ROW,), clean=True, **options)
    return unpacked(found.select(ROW, "sanitised"), F.coalesce("sanitised", F.col(ROW)["text"]))


def op3_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = spans(load(spark, sf_dir, "documents"))
    return found.select("doc_id", *[f"n_{k}" for k in KINDS], F.sha2(F.array_join("base", ",").cast("binary"), 256).alias("base_sha256"), F.array_join("spans", ",").alias("spans"))

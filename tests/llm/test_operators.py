"""The text operators: brute force, round trips, odd inputs."""

import hashlib
import html.parser
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from entity_engine.llm import decontamination, html_text, jaccard_join, language_id, license_scan, packing, pii, quality_classifier, quality_rules, registry, stages, toxicity
from tests.conftest import MEDIUM, SMALL

ODD = "doc_id bigint, text string, lang string, score double, spans string, row bigint, key string"


def odd_rows(spark):
    rows = [(1, None, None), (2, "", "en"), (3, " \n\t ", "en"), (4, "one", None), (4, "one", None), (None, "no id here at all", "en"), (5, "a b c d e f " * 3000, "en"), (6, "é😀 " * 50, "fr"), (7, "mail me at a.b@c.de or +1 (017) 555-7713", "en"), (8, "x" * 50_000, "de")]
    return spark.createDataFrame([(i, t, lang, 0.0, "x", 1, "k") for i, t, lang in rows], ODD)


def labelled(spark):
    return spark.createDataFrame([(2, 1), (4, 0), (5, 1), (7, 0)], "doc_id bigint, label int")


def operators(spark):
    items = spark.createDataFrame([(1, "a b c d e f a b c d"), (2, None), (3, ""), (4, "one")], "item_id bigint, text string")
    return {
        "pack": lambda d: packing.pack(d),
        "join": lambda d: jaccard_join.jaccard_components(d),
        "pii": lambda d: pii.spans(d),
        "language": lambda d: language_id.identify(d, language_id.fit(d)),
        "license": lambda d: license_scan.scan(d),
        "quality": lambda d: quality_classifier.classify(d, quality_classifier.fit(d, labelled(spark), "label"), 1),
        "decontaminate": lambda d: decontamination.decontaminate(d, items),
        "rules": lambda d: quality_rules.quality_rules(d),
        "toxicity": lambda d: toxicity.detect(d, toxicity.fit(d, labelled(spark), "label")),
    }


@pytest.mark.parametrize("name", ["pack", "join", "pii", "language", "license", "quality", "decontaminate", "rules", "toxicity"])
def test_odd_and_empty_tables(spark, name):
    run, rows = operators(spark)[name], odd_rows(spark)
    got = run(rows).toPandas()
    assert run(rows.limit(0)).count() == 0
    if name == "license":
        assert len(got) == 0
    elif name == "pack":
        assert got.groupby("doc_id", dropna=False).ngroups == 9
    else:
        assert len(got) == 10


def without_items(rows):
    items = rows.sparkSession.createDataFrame([(1, "a b c d e f a b c d"), (2, None), (3, ""), (4, "one")], "item_id bigint, text string")
    return stages.without_benchmark(rows, items)


@pytest.mark.parametrize("stage", [stages.keep_quality, stages.one_of_each_group, without_items, stages.without_personal_data])
def test_stages_keep_columns(spark, stage):
    rows = odd_rows(spark)
    for name in ("kept", "base", "context", "clean_text", "keys", "__items"):
        rows = rows.withColumn(name, F.lit("x"))
    got = stage(rows)
    assert got.columns == rows.columns
    assert got.count() <= 10
    assert stage(rows.limit(0)).count() == 0


@pytest.mark.parametrize("name", sorted(registry.ORACLES))
def test_equals_sql(name, compare):
    compare(registry.QUERIES[name], registry.ORACLES[name])


def documents(spark):
    return spark.read.parquet(f"{SMALL}/documents.parquet").toPandas().set_index("doc_id")


def test_packing_round_trip(spark):
    from tokenizers import Tokenizer

    encode = Tokenizer.from_file(packing.tokenizer_path()).encode
    pieces = registry.QUERIES["op1_packing"](spark, SMALL).toPandas()
    for doc_id, text in documents(spark).text.items():
        ids = np.array([*encode(text or "", add_special_tokens=False).ids, 2], "<u4")
        mine, at = pieces[pieces.doc_id == doc_id].sort_values("start"), 0
        for p in mine.itertuples():
            assert p.start == at and p.doc_tokens == len(ids) and zlib.crc32(ids[at : at + p.length].tobytes()) == p.ids_crc32
            at += p.length
        assert at == len(ids)
    for _, s in pieces.groupby("sequence_id"):
        s = s.sort_values("offset")
        assert (s.offset.to_numpy() == np.concatenate(([0], s.length.cumsum()[:-1]))).all() and s.length.sum() <= 4096
    assert packing.padding(packing.pack(spark.read.parquet(f"{SMALL}/documents.parquet"))).first()["padded"] == 0


def test_fill_is_the_best_subset():
    rng = np.random.default_rng(0)
    for _ in range(200):
        lengths = {int(x): int(rng.integers(1, 4)) for x in rng.integers(1, 20, 5)}
        room, sums = int(rng.integers(1, 50)), {0}
        for length, count in lengths.items():
            sums = {s + k * length for s in sums for k in range(count + 1) if s + k * length <= room}
        got = packing.fill(room, lengths)
        assert sum(a * b for a, b in got.items()) == max(sums) and all(got[a] <= lengths[a] for a in got)


def test_encoder_equals_tokenizer():
    import random

    rng = random.Random(3)
    letters = [*"aAbZéÉßİıǅ’'s.,!>|<-_09²½ \n\t\r Å漢😀", "'s", "'LL", "<|endoftext|>", "<|STARTOFTEXT|>", "  ", ", "]
    texts = ["".join(rng.choices(letters, k=rng.randint(0, 20))) for _ in range(3000)]
    encoder = packing.Encoder(packing.tokenizer_path())
    for text, got in zip(texts, encoder(texts, None), strict=True):
        assert got.tolist() == encoder.tokenizer.encode(text, add_special_tokens=False).ids


@pytest.mark.parametrize("split", [False, True])
def test_large_cells_lose_no_link(spark, monkeypatch, split):
    """Near copies around one text, at distances about the threshold: more of them than a small cell holds. Also with cells of
    several chunks and regions that are split."""
    if split:
        monkeypatch.setattr(jaccard_join, "CHUNK_SHINGLES", 3000)
        monkeypatch.setattr(jaccard_join, "HOT_REGION", 20)
        monkeypatch.setattr(jaccard_join, "SHARE", 1)
    rng = np.random.default_rng(1)
    base = [f"w{i}" for i in range(150)]
    texts = []
    for i in range(120):
        words = list(base)
        for at in rng.integers(0, 150, rng.integers(1, 9)):
            words[at] = f"x{rng.integers(0, 40)}"
        texts.append((i, " ".join(words)))
    got = dict(jaccard_join.jaccard_components(spark.createDataFrame(texts, "doc_id bigint, text string"), 4, 85).select("doc_id", "component_id").collect())
    sets = [{tuple(t.split()[k : k + 4]) for k in range(len(t.split()) - 3)} for _, t in texts]
    comp = list(range(len(texts)))
    for i in range(len(texts)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if 100 * both >= 85 * (len(sets[i]) + len(sets[j]) - both):
                a, b = comp[i], comp[j]
                comp = [min(a, b) if c in (a, b) else c for c in comp]
    assert got == dict(enumerate(comp))


def test_pivot_without_id_loses_no_link(spark):
    """Two near copies that meet only where a set of null ids is the pivot; and two texts under one id."""
    shingle = jaccard_join._shingler(4)
    set_of = lambda words: jaccard_join._set_id(shingle(" ".join(words).encode()))
    for k in range(100):
        base = [f"w{k}x{i}" for i in range(120)]
        left, right = [*base, "left"], ["right", *base]
        if set_of(base) < min(set_of(left), set_of(right)):
            break
    other = [f"o{i}" for i in range(120)]
    rows = [(None, base), (1, left), (2, right), (3, other), (3, [*base, "more"]), (4, [*other, "last"])]
    docs = spark.createDataFrame([(i, " ".join(w)) for i, w in rows], "doc_id bigint, text string")
    got = sorted(jaccard_join.jaccard_components(docs, 4, 85).select("doc_id", "component_id").collect(), key=str)
    assert sorted(map(str, got)) == sorted(f"Row(doc_id={i}, component_id={c})" for i, c in [(None, 1), (1, 1), (2, 1), (3, 1), (3, 3), (4, 3)])


def test_base_spans_by_plain_patterns(spark):
    got = registry.QUERIES["op3_pii"](spark, SMALL).toPandas().set_index("doc_id")
    kinds = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}
    for doc_id, text in documents(spark).text.items():
        found = []
        for k, (kind, pattern) in enumerate(kinds.items()):
            for m in re.finditer(pattern, text or ""):
                n = len(re.sub("[^0-9]", "", m[0]))
                fine = {"email": True, "ip": all(int(x) <= 255 for x in m[0].split(".")) if kind == "ip" else True, "card": 12 <= n <= 19 and pii.luhn(re.sub("[^0-9]", "", m[0])), "phone": 9 <= n <= 15}[kind]
                if fine:
                    found.append((m.start(), k, m.end(), kind))
        digest = hashlib.sha256(",".join(f"{kind}:{a}:{b}" for a, _, b, kind in sorted(found)).encode()).hexdigest()
        assert got.base_sha256[doc_id] == digest


def test_revealing_terms(spark):
    rows = [(i, f"please ask alice{i % 2} about case {i} of zorbland by mail to chief@corp.example and thank her") for i in range(12)]
    rows += [(100 + i, f"please ask bob{i} about case {i} of nothing by mail to user{i}@corp.example and thank her") for i in range(40)]
    found = pii.spans(spark.createDataFrame(rows, "doc_id bigint, text string")).toPandas().set_index("doc_id").spans
    text = dict(rows)[0]
    marked = {text[int(a) : int(b)] for k, a, b in (s.split(":") for s in found[0]) if k in ("term", "removed")}
    assert "zorbland" in marked and "please" not in marked
    assert pii.replaced("to a@b.cd now", ["email:3:9"]) == "to <EMAIL> now"
    assert pii.replaced("by \"Zorbland\" or x.", ["term:3:13", "removed:17:19"]) == "by Z… or "


def test_item_counts_and_disclosure_by_brute_force(spark):
    """Document counts of terms and classes, and PMI over information content, counted again in dictionaries."""
    from collections import Counter, defaultdict

    texts = [*documents(spark).text.fillna(""), "ask Zorbland at one@corp.example or +1 (017) 555-7713 soon", "zorbland, the one@corp.example of old", "\u00a0½ x\u00a0y"]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    n_item = Counter()
    for t in texts:
        terms = {pii.term_of(w) for w in re.findall(r"[^\x20\x09-\x0D]+", t)} - {""}
        n_item.update(terms | {"\0" + w[0] for w in terms})
    got = {r.item: r.n_item for r in pii.item_counts(docs).collect()}
    assert got == {pii.digest(w): n for w, n in n_item.items()}
    assert spark.range(1).select(F.xxhash64(F.lit("zorbland é"))).first()[0] == pii.digest("zorbland é")

    rows = pii.base_rows(docs.withColumn("lang", F.lit("en"))).cache()
    both, entity, contexts = Counter(), Counter(), defaultdict(set)
    for r in rows.filter(F.size("context") > 0).collect():
        entity.update({c.entity for c in r.context})
        for c in r.context:
            for item in ({c.term, "\0" + c.term[0]} if c.term else ()):
                contexts[c.entity, item].add(c.digest)
        both.update({(c.entity, item) for c in r.context if c.term for item in (c.term, "\0" + c.term[0])})
    want, wide = {}, set()
    for (e, item), n in both.items():
        chance, seen = entity[e] / len(texts), len(contexts[e, item])
        share = (seen * n / n_item[item] + chance) / (seen + 1)
        if (d := np.log(share / chance) / -np.log(chance)) >= 0.8:
            want[e, item] = d
    found = {(r.entity, r.term): r for r in pii.revealing_terms(docs, rows).collect()}
    assert found.keys() == {k for k in want if k[1][0] != "\0"} and any("zorbland" in k for k in found)
    for (e, term), r in found.items():
        assert r.disclosure == pytest.approx(want[e, term])
        assert (r.kind == "removed") == (want[e, term] >= 0.95 or (e, "\0" + term[0]) in want)


def test_terms_of_values_met_once(spark):
    """One context is enough for a word found nowhere else, all through the document; a word met in other documents stays."""
    rest = " and".join(f" so far{i}" for i in range(12))
    rows = [(0, f"ask Zorbland of the usual office at one@corp.example today{rest} says zorbland")] + [(1 + i, f"the usual office sees case {i} and more") for i in range(150)]
    found = pii.spans(spark.createDataFrame(rows, "doc_id bigint, text string")).toPandas().set_index("doc_id").spans
    marked = [rows[0][1][int(a) : int(b)] for k, a, b in (s.split(":") for s in found[0]) if k in ("term", "removed")]
    assert marked.count("Zorbland") == marked.count("zorbland") == 1 and not {"the", "usual", "office"} & set(marked)
    assert all(len(found[i]) == 0 for i in range(1, 151))


def test_terms_are_found_on_the_tables(spark):
    got = registry.QUERIES["op3_pii"](spark, SMALL).toPandas()
    assert got.spans.str.contains("term:|removed:").any()


def test_forward_backward_equals_enumeration():
    import itertools

    rng = np.random.default_rng(2)
    lengths = np.array([4, 2])
    emission, transition = rng.normal(size=(6, 3)), rng.normal(size=(3, 3))
    _, _, place = language_id.ragged(lengths)
    laid = np.empty_like(emission)
    laid[place] = emission
    post = language_id.forward_backward(laid, transition, lengths)[0][place]
    for start, n in ((0, 4), (4, 2)):
        mass = np.zeros((n, 3))
        for path in itertools.product(range(3), repeat=n):
            w = np.exp(sum(emission[start + t, path[t]] for t in range(n)) + sum(transition[path[t], path[t + 1]] for t in range(n - 1)))
            for t in range(n):
                mass[t, path[t]] += w
        assert np.allclose(post[start : start + n], mass / mass.sum(axis=1, keepdims=True))


def test_fm_index_finds_all():
    rng = np.random.default_rng(3)
    s = rng.integers(1, 5, 400)
    s[100:160] = 2
    index = decontamination.FMIndex(s, 5, 8)
    for width in (1, 3, 10):
        patterns = np.array([s[i : i + width] for i in rng.integers(0, 390 - width, 20)])
        low, high = index.search(patterns)
        for p, a, b in zip(patterns, low, high, strict=True):
            want = [i for i in range(len(s) - width + 1) if (s[i : i + width] == p).all()]
            assert sorted(index.locate(np.arange(a, b)).tolist()) == want


def test_benchmark_in_parts(spark, monkeypatch):
    """Passes over parts of the benchmark find what one pass finds, kept columns and clean texts too."""
    docs, items = (spark.read.parquet(f"{SMALL}/{name}.parquet") for name in ("documents", "benchmark"))
    copied = items.limit(20).select(F.lit(10**6).cast("long").alias("doc_id"), F.concat(F.lit("before "), "text", F.lit(" between "), "text").alias("text"), F.lit("en").alias("lang"))
    docs = docs.select("doc_id", "text", "lang").unionByName(copied)

    def found():
        rows = decontamination.decontaminate(docs, items, keep=("lang",), clean=True).collect()
        return sorted(map(str, (tuple(r) for r in rows)))

    whole = found()
    assert sum("[]" not in r for r in whole) >= 20
    monkeypatch.setattr(decontamination, "PART_BYTES", items.agg(F.sum(F.octet_length("text"))).first()[0] // 3)
    assert len(decontamination._parts(items)) >= 3
    assert found() == whole


def test_templates_in_parts(spark, monkeypatch):
    rows = [(k, f"some words before {text} and some after") for k, text in enumerate(license_scan.TEMPLATES.values())]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    whole = sorted(map(tuple, license_scan.scan(docs).collect()))
    assert len(whole) >= len(rows)
    monkeypatch.setattr(license_scan, "PART_WORDS", 120)
    assert sorted(map(tuple, license_scan.scan(docs).collect())) == whole
    assert license_scan.scan(docs, {}).count() == 0


def test_base_counts_by_plain_loops(spark):
    got = registry.QUERIES["op9_quality_rules"](spark, SMALL).toPandas().set_index("doc_id")
    for doc_id, text in documents(spark).text.items():
        words = re.findall(r"[^\x20\x09-\x0D]+", text or "")
        lines, seen, dup = (text or "").split("\n"), set(), 0
        for line in lines:
            dup += line in seen and bool(re.search(r"[^\x20\x09-\x0D]", line))
            seen.add(line)
        windows = [tuple(words[i : i + 3]) for i in range(len(words) - 2)]
        many = {w for w in windows if windows.count(w) > 1} if len(windows) < 3000 else {w for w, n in __import__("collections").Counter(windows).items() if n > 1}
        inside = {i + k for i, w in enumerate(windows) if w in many for k in range(3)}
        row = got.loc[doc_id]
        assert (row.n_words, row.word_chars, row.n_symbols, row.n_dup_lines, row.n_repeat_words) == (len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text or "")), dup, len(inside))
        assert row.base_failed == (len(words) < 50 or 100 * len(inside) > 50 * len(words)) and not (row.base_failed and row.kept)


def kneser_ney_by_dictionaries(texts: list[bytes], order: int):
    """The log-probability of each byte of a text, by counting in dictionaries."""
    from collections import Counter, defaultdict

    counts = {order: Counter(g for t in texts for g in windows(t, order))}
    for k in range(order - 1, 0, -1):
        counts[k] = Counter(g[1:] for g in counts[k + 1])
    discounts, totals, masses = {}, {}, {}
    for k in range(1, order + 1):
        n = [sum(c == i for c in counts[k].values()) for i in range(1, 5)]
        y = n[0] / (n[0] + 2 * n[1]) if n[0] + 2 * n[1] else 0.5
        discounts[k] = [min(max(i - (i + 1) * y * (n[i] / n[i - 1] if n[i - 1] else 1.0), 0.1), i - 0.05) for i in (1, 2, 3)]
        totals[k], masses[k] = defaultdict(float), defaultdict(float)
        for g, c in counts[k].items():
            totals[k][g[:-1]] += c
            masses[k][g[:-1]] += discounts[k][min(c, 3) - 1]

    def p(g: bytes) -> float:
        k = len(g)
        if not k:
            return 1 / 257
        if g[:-1] not in totals[k]:
            return p(g[1:])
        c = counts[k].get(g, 0)
        return (max(0.0, c - discounts[k][min(c, 3) - 1]) if c else 0.0) / totals[k][g[:-1]] + masses[k][g[:-1]] / totals[k][g[:-1]] * p(g[1:])

    return lambda text: sum(float(np.log(p(g))) for g in windows(text, order))


def windows(text: bytes, order: int) -> list[bytes]:
    padded = b"\0" * (order - 1) + text
    return [padded[i : i + order] for i in range(len(text))]


def test_kneser_ney_equals_dictionaries(spark):
    """Each text under the model of the other half, as broadcast and as join; the figures of both are the same to the bit."""
    docs = spark.read.parquet(f"{SMALL}/documents.parquet").select("doc_id", F.substring("text", 1, 700).alias("text"), "lang").filter("text <> ''")
    model = quality_rules.kneser_ney(quality_rules.count_ngrams(docs, 3), 3).cache()
    a = {r[0]: r[1] for r in quality_rules.score(docs, model, 3).select("doc_id", "log_ppl").collect()}
    b = {r[0]: r[1] for r in quality_rules.score(docs, model, 3, most=0).select("doc_id", "log_ppl").collect()}
    assert a == b
    rows = [(r.doc_id, r.text.encode(), r.lang or "") for r in docs.collect()]
    models = {}
    for lang in {r[2] for r in rows}:
        for part in (0, 1):
            models[lang, part] = kneser_ney_by_dictionaries([t for _, t, x in rows if x == lang and quality_rules.half(t) == part], 3)
    for doc_id, text, lang in rows[:60]:
        assert a[doc_id] == pytest.approx(-models[lang, 1 - quality_rules.half(text)](text) / max(1, quality_rules.letters(text)), abs=2e-3)


def test_hash_array_finds_what_it_holds():
    rng = np.random.default_rng(4)
    for n in (1, 2, 3, 1000):
        keys = rng.choice(1 << 40, n, replace=False).astype(np.int64)
        array = quality_rules.HashArray(keys, np.arange(n) + 1)
        values, found = array.find(np.concatenate((keys, keys + (1 << 41))))
        assert values[:n].tolist() == [*range(1, n + 1)] and found[:n].all() and not found[n:].any() and not values[n:].any()


def test_bands_reject_junk_and_keep_clean_texts(spark):
    """Both bands on the given tables; and texts with shuffled letters or in the wrong language."""
    judged = registry.QUERIES["op9_quality_rules"](spark, MEDIUM).filter("NOT base_failed").toPandas()
    judged = judged.merge(spark.read.parquet(f"{MEDIUM}/labels.parquet").toPandas(), on="doc_id")
    assert judged[judged.quality == 0].kept.mean() < 0.2 and judged[judged.quality == 1].kept.mean() > 0.97
    rng = np.random.default_rng(5)
    clean = spark.read.parquet(f"{MEDIUM}/documents.parquet").filter("lang IN ('en', 'fr')").select("doc_id", "text", "lang").toPandas().merge(judged[judged.kept & (judged.quality == 1)][["doc_id"]], on="doc_id")
    shuffled = ["".join(rng.permutation(list(t)).tolist()) for t in clean.text[:15]]
    other = list(clean[clean.lang == "fr"].text[:10])
    rows = [*zip(clean.doc_id.tolist(), clean.text, clean.lang, strict=True), *[(10**6 + i, t, "en") for i, t in enumerate(shuffled + other)]]
    got = quality_rules.quality_rules(spark.createDataFrame(rows, "doc_id bigint, text string, lang string")).filter("NOT base_failed").toPandas().set_index("doc_id")
    assert not got[got.index >= 10**6].kept.any() and got[got.index < 10**6].kept.mean() > 0.97


def test_page_layout():
    text, tables, items = html_text.text_of("<title>x</title><p>One <b>two</b><p>Three<br>four<ul><li>a<li>b<ol start=3><li>x<li>y</ol></ul><table><tr><th>Name<th>N<tr><td>Ann<td>10<tr><td>Robert<td>5</table><div style='display:none'>no</div><p hidden>no</p><script>if(a<b)</script>&amp; 3 < 4")
    assert text == "One two\n\nThree\nfour\n\n- a\n- b\n  3. x\n  4. y\n\nName    N\nAnn     10\nRobert  5\n\n& 3 < 4"
    assert (tables, items) == (1, 4)
    for broken in ("", "<", "</", "<a href='", "<p" * 100, "</li></ul></table>", "<table><td>x", "<div>" * 5000 + "deep", "<!--", "<script>x"):
        html_text.text_of(broken)


def test_odd_and_empty_pages(spark):
    rows = [(1, None, 5), (2, "", 5), (3, "<p>one", 5), (3, "<p>one", 5), (None, " no tags & none ", 5), (4, "<ul>" * 2000 + "deep " * 50_000, 5)]
    pages = spark.createDataFrame(rows, "page_id bigint, html string, n_lines int").withColumn("text", F.lit("x"))
    got = html_text.extract(pages).toPandas()
    assert len(got) == 6
    assert sorted(got.text.str.split().str.len()) == [0, 0, 1, 1, 4, 50_000]
    assert html_text.extract(pages.limit(0)).count() == 0


class Reader(html.parser.HTMLParser):
    """What is visible in a page, by the standard library's parser and a count of hidden elements that are open."""

    def __init__(self, page):
        super().__init__()
        self.found, self.hidden = [], 0
        self.feed(page)
        self.close()

    def handle_starttag(self, tag, attrs):
        self.hidden += tag in ("title", "style", "script", "aside")

    def handle_endtag(self, tag):
        self.hidden -= tag in ("title", "style", "script", "aside")

    def handle_data(self, data):
        if not self.hidden:
            self.found += data.split()


def rendered(page):
    """Words of a page's text without the marks of unordered lists."""
    return [w for line in html_text.text_of(page)[0].split("\n") for w in re.sub(r"^\s*- ", "", line).split()]


def test_visible_text_by_another_parser(spark):
    """Every visible word of the given pages and of made ones, in order, and nothing hidden."""
    pages = [r[0] for r in spark.read.parquet(f"{SMALL}/pages.parquet").select("html").collect() if r[0]]
    assert len(pages) >= 10
    for page in pages:
        assert rendered(page) == Reader(page).found
    draw = np.random.default_rng(5)

    def made(depth):
        out = []
        for _ in range(draw.integers(1, 5)):
            kind = draw.integers(0, 9 if depth else 3)
            word = f"w{draw.integers(10**6)}"
            if kind < 3:
                out.append((f" {word} ", f"{word}&amp;<br>", f"<b>{word}</b> <!-- no -->")[kind])
            elif kind < 5:
                out.append(("<aside hidden>", "<aside style='display: none'>")[kind - 3] + f"<div>{word}</div></aside>")
            elif kind < 7:
                out.append(("<div>", "<section class='a > b'>")[kind - 5] + made(depth - 1) + ("</div>", "</section>")[kind - 5])
            elif kind == 7:
                out.append("<ul>" + "".join(f"<li>{made(depth - 1)}" for _ in range(draw.integers(1, 4))) + "</ul>")
            else:
                out.append("<table>" + "<tr><td>x<td>y" * draw.integers(1, 4) + "</table>")
        return "".join(out)

    for _ in range(300):
        page = made(4)
        assert rendered(page) == Reader(page).found, page


def test_page_with_letters_that_lower_case_lengthens():
    """U+0130 takes two code points in lower case."""
    assert html_text.text_of("<title>\u0130stanbul</TITLE><p>text<textarea>\u0130n</textarea><script>\u0130 < 1</Script> more")[0] == "text\u0130n more"
    page = "<p>a <math><mi>x</mi><mo>=</mo><mn>2</mn><annotation>y</annotation></math> b<svg><defs/><title>no</title><defs><text>no</text></defs><text>one</text><text>two</text></svg>c"
    assert html_text.text_of(page)[0] == "a x=2 b\none\ntwo\nc"


def toxic_model(words=("idiot", "stupid", "scum")):
    lexicon = toxicity.Lexicon(toxicity.grammar_words() | {w: (toxicity.INSULT, 5.0) for w in words})
    return toxicity.ToxicityModel(lexicon, toxicity.grammar(), np.zeros(1), 0.0)


def test_toxicity_grammar():
    model = toxic_model()

    def total(text):
        return sum(model.clauses(text)[1])

    assert total("you are an idiot") > total("an idiot") > total("he said you are an idiot") > 0
    assert total("you are not stupid at all") < total("you are stupid")
    assert total("the weather is fine") == 0 and total("i will kill you") > total("i will kill time") == 0
    assert total("he said stop. you are an idiot") == total("you are an idiot")


def test_composed_machine_equals_its_transducers_in_turn():
    stages_ = [
        toxicity.window(toxicity.REPORT, {toxicity.INSULT: toxicity.QUOTED, toxicity.THREAT: toxicity.OTHER}, 10),
        toxicity.window(toxicity.NEGATION, {toxicity.INSULT: toxicity.NEGATED, toxicity.THREAT: toxicity.OTHER}, 3),
        toxicity.window(toxicity.TARGET, {toxicity.INSULT: toxicity.AIMED}, 5),
        toxicity.window(toxicity.THREAT, {toxicity.TARGET: toxicity.AIMED_THREAT}, 3),
    ]
    machine, rng = toxicity.grammar(), np.random.default_rng(6)
    for _ in range(300):
        tape = want = rng.integers(0, 7, rng.integers(1, 40)).tolist()
        for stage in stages_:
            state, out = stage.start, []
            for symbol in want:
                symbol, state = stage.step(state, symbol)
                out.append(symbol)
            want = out
        state, got = machine.start, []
        for symbol in tape:
            symbol, state = machine.step(state, symbol)
            got.append(symbol)
        assert got == want


def test_toxicity_rests_on_the_grammar():
    """Texts that differ only in what stands around the insults: told apart by the machine, not without it."""
    rng = np.random.default_rng(7)
    filler = [f"word{i}" for i in range(60)]

    def text(*clauses):
        return ". ".join(" ".join(rng.choice(filler, 6)) for _ in range(4)) + ". " + ". ".join(clauses) + "."

    rows = []
    for i in range(120):
        w = ("idiot", "scum")[i % 2]
        rows += [(text(f"you are {w}", f"they look {w} {filler[i % 50]}"), 1), (text("you are fine", f"they look well {filler[i % 50]}"), 0)]
    model = toxicity.fit_rows(rows, {0: 120, 1: 120})
    probes = ["you are an idiot", "he said you are an idiot", "you are not an idiot", "they claimed she is scum"]
    assert [model.score(p) >= 0.7 for p in probes] == [True, False, False, False]
    scores = [model.score(p) for p in probes]
    model.machine = toxicity.Transducer()
    assert len({round(model.score(p), 3) for p in probes[:3]}) == 1 and len({round(x, 3) for x in scores[:3]}) > 1


def test_toxicity_held_out(spark):
    got = registry.QUERIES["op10_toxicity"](spark, MEDIUM).filter("held_out").toPandas().merge(spark.read.parquet(f"{MEDIUM}/labels.parquet").toPandas(), on="doc_id")
    hit = (got.predicted == 1) & (got.toxic == 1)
    # a few toxic rows of this table have no insult at all: copies turned into junk
    assert hit.sum() / (got.predicted == 1).sum() >= 0.9 and hit.sum() / (got.toxic == 1).sum() >= 0.7


def test_quality_held_out_and_by_plain_loops(spark):
    got = registry.QUERIES["op7_quality_classifier"](spark, MEDIUM).filter("held_out").toPandas().merge(spark.read.parquet(f"{MEDIUM}/labels.parquet").toPandas(), on="doc_id")
    assert (got.predicted == got.quality).mean() > 0.93
    rows = [("clean words here and there", 1), ("### junk *** junk ***", 0)] * 10
    model = quality_classifier.train(rows, buckets=1 << 12, epochs=4)
    for t in ("clean words there", "*** junk ### words", "", "x"):
        features, weights = quality_classifier.document_features(t, 1 << 12)
        logits = model.bias + sum((w * model.table[f] for f, w in zip(features, weights, strict=True)), np.zeros(2))
        p = np.exp(logits - logits.max())
        assert model.reader()([t])[0] == pytest.approx(p / p.sum(), abs=1e-4)


def test_training_sample_is_bounded_and_whole(spark):
    docs = spark.createDataFrame([(i, f"text {i} " + "x" * (i % 7) * 100) for i in range(400)] + [(3, "another")], "doc_id bigint, text string")
    labels = spark.createDataFrame([(i, i % 2) for i in range(400)] + [(5, 0)] * 50 + [(None, 1), (9, None)], "doc_id bigint, y int")
    from entity_engine.llm.common import training_texts

    rows = training_texts(docs, labels, "y", 40)
    assert sorted(y for _, y in rows) == [0] * 40 + [1] * 40 and all(t == "another" or len(t) == len(f"text {t.split()[1]} ") + int(t.split()[1]) % 7 * 100 for t, _ in rows)
    assert sum(len(t) for t, y in training_texts(docs, labels, "y", 400, 5000) if y) <= 5000
    assert training_texts(docs.limit(0), labels, "y", 40) == [] and training_texts(docs, labels.limit(0), "y", 40) == []


def test_language_of_texts_without_letters(spark):
    rows = [(1, "½ ²"), (2, "① 12"), (3, "été"), (4, None), (5, "_ 7"), (6, "漢")]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    model = language_id.train([("the cat and the dog", "en"), ("le chat et le chien", "fr")])
    got = {r.doc_id: r.lang_pred for r in language_id.identify(docs, model).collect()}
    assert all((got[i] == "und") == (not t or not any(map(str.isalpha, t))) for i, t in rows)


def test_held_out_accuracy(spark):
    lang = registry.QUERIES["op4_language_id"](spark, SMALL).filter("held_out").toPandas().merge(documents(spark).reset_index(), on="doc_id")
    assert (lang.lang == lang.lang_pred).mean() > 0.95
    from entity_engine.llm.quality_classifier import train

    rows = [("clean words here and there", 1), ("### junk *** junk ***", 0)] * 10
    model = train(rows, buckets=1 << 12, epochs=8)
    good, bad = model.reader()(["clean words there", "*** junk ###"])
    assert good[1] > 0.5 > bad[1]


def test_pipeline_on_small_tables(spark):
    import corpus_pipeline

    pieces = corpus_pipeline.run(spark, SMALL)
    kept = {r[0] for r in pieces.select("doc_id").distinct().collect()}
    docs = documents(spark)
    assert 0 < len(kept) < len(docs)
    assert len({docs.text[i] for i in kept}) == len(kept)

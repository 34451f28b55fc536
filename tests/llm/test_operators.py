"""Each operator against a plain version on small tables, with nulls, empty and repeated rows, and clashing columns."""

import hashlib
import re
import zlib
from collections import Counter

import pytest
from pyspark.sql import functions as F

from tests.conftest import SF
from twotier.llm import html, licenses, mixing, near_dups, packing, quality, quotations, sharding, suffix_dedup, vector_scan

TEXTS = [
    None, "", " \n\t ", "one", "same text here", "same text here", "x" * 30_000, "word " * 400,
    "Licensed under the Apache License, Version 2.0. All Rights Reserved. cc by cc by-sa 4.0",
    "日本語 🎉 naïve café 'S don’t <|endoftext|>  two  spaces", "\x00 control \x0b chars",
]


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i, t, None if i % 4 == 3 else "en", None if i == 2 else f"s{i % 3}", 0, "clash") for i, t in enumerate(TEXTS)]
    rows += [rows[4], (None, "no id at all", "en", "s1", 0, "clash")]
    extra = spark.read.parquet(f"{SF}/documents.parquet").where("doc_id < 60").selectExpr("doc_id + 1000", "text", "lang", "source", "n_chars", "'clash'")
    base = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, size string")
    return base.union(extra).withColumns({"h": F.lit("clash"), "node": F.lit("clash"), "value": F.lit(1)}).cache()


@pytest.fixture(scope="module")
def empty(docs):
    return docs.limit(0)


def rows_of(docs):
    return [(r["doc_id"], r["text"]) for r in docs.collect()]


def test_sharding(docs, empty):
    found = sharding.assign_shards(docs, 5).collect()
    want = Counter((d, len((t or "").encode()) + 8, zlib.crc32((t or "").encode())) for d, t in rows_of(docs))
    assert Counter((r["doc_id"], r["size"], r["text_crc32"]) for r in found) == want
    sizes = Counter()
    for r in found:
        sizes[r["shard"]] += r["size"]
    largest, mean = max(r["size"] for r in found), sum(sizes.values()) / 5
    assert all(abs(s - mean) <= largest for s in sizes.values())
    for s in sizes:
        assert sorted(r["slot"] for r in found if r["shard"] == s) == list(range(sum(r["shard"] == s for r in found)))
    assert sharding.assign_shards(empty, 5).count() == 0


def test_sharding_unfolds_repeated_rows(spark):
    many = spark.range(25_000).select(F.lit(7).alias("doc_id"), F.lit("copy").alias("text"))
    found = sharding.assign_shards(many, 4).groupBy("shard").agg(F.count(F.lit(1)).alias("n"), F.max("slot").alias("m")).collect()
    assert {(r["n"], r["m"]) for r in found} == {(6250, 6249)}


def test_html():
    page = "<html><head><title>t</title></head><body><header>Logo</header><nav><li>a</nav><div class='cookie-notice'>We use</div><article><header><h1>T &amp; x</h1><p>by me</p></header><p>Hello <b>wor</b>ld<p>second&nbsp;para<ul><li>one<li>two</ul><div class='ad'>buy</div><section id=comments><p>nice</p></section></article><footer>f</footer>"
    assert html.Page(page).main_text() == "T & x\nHello world\nsecond para\none\ntwo"
    assert html.Page("<script>if(a<b){'</p>'}</script>a < b <p>c").main_text() == "a < b\nc"
    assert html.Page("").main_text() == ""


def test_style_tree_finds_furniture(spark):
    rows = [(i, f"http://h.example/{i}", f"<body><div class=box>Same on every page</div><div class=body><p>Text {i} of the page</p></div>") for i in range(12)]
    rows += [(99, None, None), (0, rows[0][1], rows[0][2])]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("text", F.lit("clash"))
    found = {(r["page_id"], r["text"], r["n_chars"]) for r in html.extract(pages).collect()}
    assert found == {(i, f"Text {i} of the page", len(f"Text {i} of the page")) for i in range(12)} | {(99, "", 0)}
    assert html.extract(pages.limit(0)).count() == 0


def test_licenses(docs, empty):
    lower = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    found = {}
    for r in licenses.scan(docs).collect():
        found.setdefault(r["doc_id"], r)
    rules = licenses.rules()
    assert len(rules) > 200
    for doc, text in rows_of(docs):
        words = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (text or "").translate(lower))
        places = [(i, label) for i in range(len(words)) for p, label in licenses.BASE.items() if words[i : i + len(p.split())] == p.split()]
        r = found[doc]
        assert (r["n_words"], r["n_base"], r["base_labels"]) == (len(words), len(places), ",".join(sorted({x for _, x in places})))
        assert (r["first_word"], r["last_word"]) == ((min(places)[0], max(places)[0]) if places else (None, None))
        line, have = " " + " ".join(words) + " ", set(words)
        seen = [(line[: m.start()].count(" ") - 1, line[: m.start()].count(" ") + m[0].count(" "), tier, no) for no, (_, k, x, tier, _) in enumerate(rules) if k in have for m in re.finditer(f"(?<= )(?:{x})(?= )", line)]
        rank = lambda d: (d[2], d[1] - d[0], -d[3])
        kept = [d for d in seen if not any(e[0] <= d[0] and e[1] >= d[1] and rank(e) > rank(d) for e in seen)]
        assert sorted((s["first"], s["stop"], s["priority"], s["rule"]) for s in r["spans"] or []) == sorted(kept)
    assert licenses.scan(empty).count() == 0


def test_quotations(spark):
    rows = [(1, 0, "user", "Hello there, how are you today?\nSecond passage of mine."), (1, 1, "assistant", "On Monday X wrote:\n> Second passage of mine.\nI answer the second."), (1, 2, "user", "Unrelated new topic here"), (1, 3, "assistant", "> > Second passage of mine.\n> I answer the second.\nNested reply."), (2, 0, "user", "> Unrelated new topic HERE!\ncross link"), (2, 1, None, None), (None, 5, "user", "x")]
    table = spark.createDataFrame(rows, "conv_id long, turn int, role string, text string").withColumn("level", F.lit("clash"))
    found = {(r["conv_id"], r["turn"]): r for r in quotations.format_conversations(table).collect()}
    assert [found[1, t]["position"] for t in range(4)] == [0, 1, 3, 2]
    assert found[1, 1]["text"] == "I answer the second." and found[1, 1]["parent_turn"] == 0
    assert found[1, 3]["parent_turn"] == 1 and found[1, 3]["thread"] == 0 and found[1, 3]["text"] == "Nested reply."
    assert (found[2, 0]["parent_conv"], found[2, 0]["parent_turn"]) == (1, 2)
    assert found[2, 1]["text"] == "" and found[None, 5]["quotes"] == 0
    assert quotations.format_conversations(table.limit(0)).count() == 0


def test_vectors(spark):
    from pyspark.sql.types import ArrayType, FloatType, LongType, StructField, StructType

    base = spark.read.parquet(f"{SF}/embeddings.parquet").limit(300).select("vec_id", "embedding").collect()
    rows = [(r["vec_id"], list(r["embedding"])) for r in base] + [(1000 + i, list(base[0]["embedding"])) for i in range(30)]
    rows += [(5000, None), (5001, [None] * 64), (5002, [float("nan")] * 64), (5003, [float("inf")] * 64)]
    table = spark.createDataFrame(rows, StructType([StructField("vec_id", LongType()), StructField("embedding", ArrayType(FloatType()))])).withColumn("x", F.lit("clash"))
    exact = {r["vec_id"]: r["x"] for r in vector_scan.integer_vectors(table).collect()}
    want = set()
    for q in (i for i in exact if i % 100 == 0):
        best = sorted((-sum(a * b for a, b in zip(exact[q], x, strict=True)), i) for i, x in exact.items() if i != q)[:10]
        want |= {(q, k + 1, i, -s) for k, (s, i) in enumerate(best)}
    assert {tuple(r) for r in vector_scan.top_k(table, F.col("vec_id") % 100 == 0).collect()} == want
    assert vector_scan.top_k(table.limit(0), F.col("vec_id") % 100 == 0).count() == 0


def test_packing(docs, empty):
    from tokenizers import Tokenizer

    model = Tokenizer.from_file(packing.default_tokenizer())
    model.encode_special_tokens = True
    ids = {}
    for doc, text in rows_of(docs):
        ids.setdefault(doc, model.encode(text or "", add_special_tokens=False).ids + [0])
    found = packing.pack_documents(docs).collect()
    assert sum(r["length"] for r in found) == sum(len(ids[d]) for d, _ in rows_of(docs))
    fill = {}
    for r in found:
        part = ids[r["doc_id"]][r["start"] : r["start"] + r["length"]]
        raw = b"".join(i.to_bytes(4, "little") for i in part)
        assert len(part) == r["length"] and zlib.crc32(raw) == r["ids_crc32"] and r["doc_tokens"] == len(ids[r["doc_id"]])
        fill.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for parts in fill.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= 1024
    assert len(fill) <= sum(r["length"] for r in found) / 1024 * 1.1 + 2
    assert packing.pack_documents(empty).count() == 0


def test_column_generation_beats_rounding_only():
    found = packing.plan({5: 40, 3: 70, 2: 10}, 8)
    sequences = max(seq + (hi - lo) // a for _, lo, hi, a, seq, _ in found)
    assert sequences <= 56 and sum(hi - lo for _, lo, hi, *_ in found) == 120


def test_longest_previous_factors():
    for text in (b"", b"a", b"aaaa", b"abababab", b"mississippi", b"abcabxabcab"):
        want = [max([0, *(k for j in range(i) for k in range(1, len(text) - i + 1) if text[j : j + k] == text[i : i + k])]) for i in range(len(text))]
        assert suffix_dedup.longest_previous_factors(text) == want


def test_repeats(spark, docs, empty, monkeypatch):
    rows = rows_of(docs)
    for ordered in (2000, 1):  # the second settles values of several runs window by window
        monkeypatch.setattr(suffix_dedup, "ORDERED", ordered)
        found = {}
        for r in suffix_dedup.digest(docs).collect():
            found.setdefault(r["doc_id"], r)
        seen = Counter(raw[i : i + 200] for _, t in rows for raw in [(t or "").encode()] for i in range(len(raw) - 199))
        for doc, text in rows:
            raw = (text or "").encode()
            gone = bytearray(len(raw))
            for i in range(len(raw) - 199):
                if seen[raw[i : i + 200]] > 1:
                    gone[i : i + 200] = b"\1" * 200
            kept = bytes(b for b, g in zip(raw, gone, strict=True) if not g)
            spans = sum(g and not (i and gone[i - 1]) for i, g in enumerate(gone))
            assert tuple(found[doc])[1:] == (len(raw), sum(gone), spans, hashlib.sha256(kept).hexdigest())
    assert suffix_dedup.digest(empty).count() == 0


def test_first_copies_stay(spark):
    passage = hashlib.sha512(b"passage").hexdigest() + hashlib.sha512(b"more").hexdigest()
    table = spark.createDataFrame([(1, "start one " + passage), (2, "other " + passage + " end"), (3, passage)], "doc_id long, text string")
    found = {r["doc_id"]: r["text"] for r in suffix_dedup.cut_repeats(table).collect()}
    assert found == {1: "start one " + passage, 2: "other end"}


def test_quality_measures():
    text = "a b c a b c\nx # $\nx # $\n \n"
    assert quality.measure(text)[:4] == (12, 12, 4, 1)
    assert quality.measure(None)[:5] == (0, 0, 0, 0, 0)
    words = text.split()
    grams = Counter(zip(words, words[1:], words[2:]))
    covered = {j for i in range(len(words) - 2) if grams[tuple(words[i : i + 3])] > 1 for j in (i, i + 1, i + 2)}
    assert quality.measure(text)[4] == len(covered)


def test_exact_binomial():
    assert abs(quality.at_most(0, 100, 0.03) - 0.97**100) < 1e-12
    assert quality.at_most(5, 5, 0.5) == 1.0


def test_certified_thresholds_keep_good_documents(spark):
    good = [(i, " ".join(f"word{(i * 31 + j * 7) % 997}" for j in range(80)), "en", i, 1) for i in range(600)]
    bad = [(1000 + i, " ".join(f"{'#%&'[j % 3]}{(i * 31 + j * 7) % 997}" for j in range(80)), "en", i, 0) for i in range(200)]
    table = spark.createDataFrame(good + bad, "doc_id long, text string, lang string, stratum long, quality int")
    kept = {r["doc_id"] for r in quality.quality(table, table.select("doc_id", "quality")).where("kept").collect()}
    assert all(d in kept for d, *_ in good) and not any(d in kept for d, *_ in bad)
    none = quality.quality(table, table.select("doc_id", "quality").limit(0))
    assert none.where("kept").count() == 800
    assert quality.quality(table.limit(0), table.limit(0)).count() == 0


def test_near_duplicates(docs, empty):
    rows = rows_of(docs)
    sets = {}
    for doc, text in rows:
        w = re.findall(r"[^\x20\x09-\x0D]+", (text or "").translate(str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")))
        sets.setdefault(doc, frozenset(tuple(w[i : i + 5]) for i in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)] if w else []))
    ids = [d for d in sets if d is not None]
    parent = {d: d for d in ids}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in ids:
        for b in ids:
            if a < b and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                parent[max(x, y)] = min(x, y)
    for r in near_dups.near_duplicates(docs).where("doc_id is not null").collect():
        assert (r["n_shingles"], r["component_id"], r["kept"]) == (len(sets[r["doc_id"]]), find(r["doc_id"]), find(r["doc_id"]) == r["doc_id"])
    assert near_dups.near_duplicates(empty).count() == 0


def test_components(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(0, 40)] + [(100, 101), (102, 101)], "a long, b long")
    found = {r["node"]: r["comp"] for r in near_dups.components(edges).collect()}
    assert set(found.values()) == {0, 100} and sum(c == 0 for c in found.values()) == 41


def test_mixing(docs, empty):
    rows = mixing.measured(docs)
    targets = {r["source"]: r for r in mixing.source_targets(rows).collect()}
    assert abs(sum(t["target"] for t in targets.values()) - sum(t["source_size"] for t in targets.values())) < 1e-6
    assert all(t["target"] <= 3 * t["source_size"] + 1e-9 for t in targets.values())
    found = mixing.mix(rows, mixing.thresholds(rows, mixing.source_targets(rows))).collect()
    assert len(found) == docs.count() and all(0 <= r["copies"] <= 3 for r in found)
    for source, t in targets.items():
        own = [r for r in found if r["source"] == source]
        taken, largest = sum(r["size"] * r["copies"] for r in own), max(r["size"] for r in own)
        assert abs(taken - t["target"]) <= max(largest, 1)
    assert mixing.mix_documents(docs).columns == docs.columns
    assert mixing.mix_documents(empty).count() == 0

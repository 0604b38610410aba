"""Corpus operators: defined edge cases, and brute-force versions on small tables."""

import base64
import collections
import gzip
import hashlib
import itertools
import random
import re
import time
import zlib
from pathlib import Path

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from sealed_sql.llm import chat_grammar, chosen_path, common, components, cws_fingerprints, flow_sharding, language_bits, license_scan, page_text, phrase_index, piece_bpe, text_hash, web_archive

SF = "/root/testdata/sf0.001"
LONG = "wort the of " * 9000
EDGE = [(1, "Alpha beta gamma delta epsilon zeta", "en", "s"), (1, "Alpha beta gamma delta epsilon zeta", "en", "s"), (2, None, None, None), (None, "", "de", "s"), (None, None, "de", "s"), (3, "...", "en", "s"), (4, LONG, "en", "s"), (5, "one", "fr", None), (5, "two é漢😀\n\n  x", "fr", "t")]
SCHEMA = "doc_id long, text string, lang string, source string"
UPPER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def words(t):
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (t or "").translate(UPPER))


@pytest.fixture(scope="module")
def edge(spark):
    return spark.createDataFrame(EDGE, SCHEMA)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.fixture(scope="module")
def docs():
    return duckdb.sql(f"SELECT doc_id, text, lang, source FROM '{SF}/documents.parquet'").fetchall()


def test_words_are_the_same_everywhere(edge):
    for r in edge.select("text", common.words(F.col("text")).alias("w")).collect():
        assert r["w"] == words(r["text"])
        assert len(text_hash.words(r["text"] or "")) == len(r["w"])
    assert len(set(text_hash.words("a b a").tolist())) == 2
    piece = text_hash._CHUNK
    t = "x" * (piece - 3) + " ab " + "y" * 9
    assert text_hash.words(t).tolist() == [text_hash.words(w)[0] for w in t.split()]


def test_archives_round_trip_and_share_payloads(spark):
    big = "<p>é" + "x" * 1500
    rows = [(1, "http://a/\n é", big), (2, None, big), (3, "u", big), (4, "u", "small"), (5, "u", "small"), (6, "u", None), (None, "u", "")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    manifest = web_archive.write(pages, web_archive.folder(spark))
    got = {r["page_id"]: r for r in web_archive.read(manifest).collect()}
    assert len(got) == 7 and got[1]["refers_to"] == got[2]["refers_to"] == 3 and got[3]["record_type"] == "response" and got[1]["payload_bytes"] == len(big.encode())
    assert got[3]["payload"] == big.encode() and got[1]["url"] == rows[0][1] and got[2]["url"] is None and got[6]["payload_bytes"] == 0
    assert {got[k]["record_type"] for k in (4, 5, 6, None)} == {"response"}
    path = manifest.select("path").first()[0].removeprefix("file://")
    with open(path, "rb") as f:
        assert gzip.decompress(f.read()).startswith(b"WARC/1.1\r\n")
    assert web_archive.read(web_archive.write(pages.limit(0), web_archive.folder(spark))).count() == 0
    data = bytearray(web_archive.record(1, "u", b"abc"))
    data[-6] ^= 1
    with pytest.raises(ValueError):
        web_archive.parse(bytes(data))


def test_pieces_equal_the_library(docs, edge, none):
    import sentencepiece

    raw = piece_bpe.default_model()
    sp, c = sentencepiece.SentencePieceProcessor(model_proto=raw), piece_bpe.Coder(raw)
    rng = random.Random(1)
    texts = [t for _, t, _, _ in docs[:60]] + ["", " ", "  a  b ", "\n\t", "a\x00b", "</s> <s>", "▁a ▁", "é漢😀", "     a" * 3] + ["".join(rng.choice("ab the in \n  éß漢😀▁</s>01") for _ in range(rng.randint(0, 40))) for _ in range(400)]
    for t in texts:
        ids = c.encode(t)
        assert ids == sp.encode(t) and c.model.decode([*ids, 2]) == sp.decode([*ids, 2])
    c.verify()
    got = piece_bpe.digests(edge, "doc_id", "text", raw).collect()
    assert len(got) == len(EDGE) and {r["n_tokens"] for r in got if r["decoded_sha256"] == hashlib.sha256(b"").hexdigest()} == {1}
    assert piece_bpe.digests(none, "doc_id", "text", raw).count() == 0
    assert piece_bpe.encoded(edge, "text", raw).columns == [*edge.columns, "piece_ids", "piece_text"]


def test_flows_move_the_fewest_bytes():
    assert flow_sharding.min_cost_flow({0: 10, 1: 2}, {0: 6, 1: 6}) == {(0, 0): 6, (0, 1): 4, (1, 1): 2}
    rng = random.Random(2)
    for _ in range(40):
        supply = {i: rng.randint(0, 50) for i in range(5)}
        total = sum(supply.values())
        capacity = {j: total // 4 + (j < total % 4) for j in range(4)}
        flow = flow_sharding.min_cost_flow(supply, capacity)
        assert all(sum(v for (i, _), v in flow.items() if i == k) == s for k, s in supply.items())
        moved = sum(v for (i, j), v in flow.items() if i != j)
        assert moved == total - sum(min(supply.get(j, 0), capacity[j]) for j in capacity)


def _sharded(rows, text="text"):
    size, slots = collections.Counter(), collections.defaultdict(list)
    for r in rows:
        size[r["shard"]] += len((r[text] or "").encode()) + 1
        slots[r["shard"]].append(r["slot"])
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    return size


def test_shards_are_near_equal_gapless_and_whole(spark, edge, none, docs):
    df = spark.createDataFrame(docs, SCHEMA)
    got = flow_sharding.reshard(df.select("doc_id", "text", "source"), common.shared_path(spark, "t")).collect()
    size = _sharded(got)
    assert len(size) == 8 and max(size.values()) <= 1.01 * min(size.values())
    assert sorted((r["doc_id"], r["text"]) for r in got) == sorted((d, t) for d, t, _, _ in docs)
    got = flow_sharding.reshard(edge.withColumn("shard", F.lit("x")).withColumn("touched", F.lit(1)).withColumn("a.b", F.lit(2)), common.shared_path(spark, "t"))
    assert sorted(got.columns) == sorted(["doc_id", "text", "lang", "source", "touched", "a.b", "shard", "slot"]) and len(_sharded(got.collect())) and got.count() == len(EDGE)
    assert flow_sharding.reshard(none, common.shared_path(spark, "t")).count() == 0
    some = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text").where("doc_id % 3 = 0")  # a scan with gaps
    assert max((s := _sharded(flow_sharding.reshard(some, common.shared_path(spark, "t")).collect())).values()) <= 1.05 * min(s.values())


def test_resharding_moves_few_bytes_and_leaves_other_files_alone(spark, monkeypatch):
    monkeypatch.setattr(flow_sharding, "BLOCK_ROWS", 10)
    monkeypatch.setattr(flow_sharding, "NEAR", 2)
    rng = random.Random(8)
    rows = [(k, "x" * rng.choice([20, 50, 400, 3000 if k % 97 == 0 else 60]), min(int(rng.expovariate(0.6)), 4)) for k in range(3000)]
    folder = common.shared_path(spark, "old")
    spark.createDataFrame(rows, "doc_id long, text string, shard int").repartition(12, "shard", F.expr("doc_id % 6")).write.partitionBy("shard").parquet(folder)
    before = {p: p.read_bytes() for p in Path(folder.removeprefix("file://")).rglob("*.parquet")}
    old = spark.read.parquet(folder)
    _, files, _, report = flow_sharding.plan(flow_sharding.stored(old), flow_sharding.folder_shard)
    touched = {r["__file"] for r in files.where("touched").collect()}
    assert 0 < len(touched) < len(before)
    size = report["bytes"].values()
    assert max(size) - min(size) <= 60 and report["moved"] <= 1.15 * report["least"]
    new = common.shared_path(spark, "new")
    out = flow_sharding.reshard(old, new, flow_sharding.folder_shard)
    got = out.collect()
    assert dict(_sharded(got)) == report["bytes"] and sorted((r["doc_id"], r["text"]) for r in got) == sorted((d, t) for d, t, _ in rows)
    assert {p: p.read_bytes() for p in before} == before
    rewritten = {r["doc_id"] for r in spark.read.parquet(new).select("doc_id").collect()}
    in_touched = {r["doc_id"] for r in old.select("doc_id", F.col("_metadata.file_path").alias("f")).collect() if r["f"] in touched}
    assert rewritten == in_touched
    stay = {d: s for d, _, s in rows}
    assert all(r["shard"] == stay[r["doc_id"]] for r in got if r["doc_id"] not in rewritten)


def test_dealing_evens_out_large_rows():
    rng = random.Random(9)
    rows = [(rng.randrange(3), rng.choice([5, 9, 40, 700]), k) for k in range(800)]
    total = sum(r[1] for r in rows)
    goal = flow_sharding._shares(total, list(range(6)))
    assert sum(goal.values()) == total and max(goal.values()) - min(goal.values()) <= 1
    have = collections.Counter()
    for (_, size, _), j in zip(rows, flow_sharding.deal(rows, goal), strict=True):
        have[j] += size
    assert max(have.values()) - min(have.values()) <= 10


PAGE = """<!DOCTYPE html><html><head><title>T</title><style>p{}</style><script>var a="<p>x</p>";</script></head><body><header><h1>Site</h1></header><nav><a>Menu</a></nav>
<div class="cookie-notice">We use cookies</div><article><h1>A &amp; B</h1><p>First   line<br>goes on<p><b>Second</b> &eacute;<div class=ad>Buy</div><!-- c --><ul><li>one</li><li>two</li></ul><div id="comments"><p>nice</p></div></article>
<aside>Side</aside><form><p>Mail</p></form><footer>&copy;</footer></body></html>"""


def test_main_text_by_structure_and_by_repeats(spark):
    same = " ".join(f"w{i}" for i in range(12))
    own = lambda k: " ".join(f"u{k}_{i}" for i in range(12))
    rows = [(1, "http://h/1", PAGE), (2, None, None), (3, "http://h/3", ""), (None, "x", "<p>plain <i>text</i>")]
    rows += [(10 + k, f"http://b/{k}", f"<div>{same} {own(k)}</div><div>ok</div><div>page {k}</div>") for k in range(3)] + [(20, "http://b/0", f"<div>{same} {own(0)}</div><div>ok</div><div>page 0</div>")]
    got = {r["page_id"]: r["text"] for r in page_text.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert got[1] == "A & B\nFirst line goes on\nSecond é\none\ntwo"
    assert got[2] == got[3] == "" and got[None] == "plain text"
    assert all(got[10 + k] == f"{own(k)}\npage {k}" for k in range(3)) and got[20] == got[10]
    assert page_text.extract(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


def test_repeats_within_articles_go(spark):
    run = lambda p, n: " ".join(f"{p}{i}" for i in range(n))
    page = lambda k: f"<article><p>{run(f'a{k}_', 30)} {run('same', 14)} {run(f'z{k}_', 9)}</p></article><div>{run('foot', 15)} own{k}</div>"
    rows = [(k, f"http://h/{k}", page(k)) for k in range(4)] + [(9, "http://other/9", page(9))]
    got = {r["page_id"]: r["text"] for r in page_text.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert all(got[k] == f"{run(f'a{k}_', 30)} {run(f'z{k}_', 9)}\nown{k}" for k in range(4))
    assert got[9] == f"{run('a9_', 30)} {run('same', 14)} {run('z9_', 9)}\n{run('foot', 15)} own9"


def test_versions_of_a_page_and_chance_phrases_stay(spark):
    run = lambda p, n: " ".join(f"{p}{i}" for i in range(n))
    rows = [(k, f"http://v/{k}", f"<div>{run('w', 80)} of day {k}</div><div>Summary</div>") for k in range(5)]
    rows += [(10 + k, f"http://p/{k}", f"<div>Summary</div><div>{run(f'o{k}_', 20)} {run('phrase', 9)} {run(f'q{k}_', 20)}</div>" if k < 4 else f"<div>{run(f'o{k}_', 40)}</div>") for k in range(9)]
    rows += [(20 + k, f"http://big/{k}", f"<p>{run(f'b{k}_', 20)} {run('rare', 13) if k < 4 else ''} {run('menu', 13)}</p>") for k in range(100)]
    rows += [(200 + k, None, f"<p>{run('same', 20)} {run(f'c{k}_', 20)}</p>") for k in range(3)]
    got = {r["page_id"]: r["text"] for r in page_text.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert all(got[k] == f"{run('w', 80)} of day {k}\nSummary" for k in range(5))
    assert all(got[10 + k] == f"Summary\n{run(f'o{k}_', 20)} {run('phrase', 9)} {run(f'q{k}_', 20)}" for k in range(4))
    assert all(got[20 + k] == f"{run(f'b{k}_', 20)}{' ' + run('rare', 13) if k < 4 else ''}" for k in range(100))
    assert all(got[200 + k] == f"{run('same', 20)} {run(f'c{k}_', 20)}" for k in range(3))


def test_names_inside_articles_do_not_delete_their_text():
    text = lambda page: [x[2] for x in page_text.blocks(page)]
    assert text('<article><div class="post-header"><h1>Title</h1></div><p>He can <a class="share">share</a> it.</p><div class="share-bar">Tweet</div><div class="ad">Buy</div></article>') == ["Title", "He can share it."]
    assert text("<article><p data=it's>one</p><p title=\"class=ad > x\">two</p></article>") == ["one", "two"]
    assert text('<body class="no-sidebar"><form id=f><article>in</article><input>out</form><div class="with-sidebar widget"><main>body</main></div><div class="site-header">h</div>') == ["in", "body"]
    assert text("<div>a < b <!--> c <!-- d --> e</div>") == ["a < b c e"] and text("a <b") == ["a"]


def test_markup_is_read_in_linear_time():
    for bad in ("<a x", "<!x", "</x", "<script></script", "<b>", "<!--", '<a x="', "<a x='", "<i></b>", "&amp", "= "):
        page = f"<article>ok {bad * (1_000_000 // len(bad))}"
        at = time.perf_counter()
        page_text.blocks(page)
        assert time.perf_counter() - at < 8, bad


def test_repeats_equal_brute_force(spark):
    """Every run of RUN tokens that stands in PAGES distinct texts of a host goes, and nothing else."""
    rng = random.Random(12)
    shared = [" ".join(f"s{j}_{i}" for i in range(rng.randint(10, 30))) for j in range(6)]
    pages = []
    for k in range(40):
        blocks = []
        for j in range(rng.randint(2, 5)):
            parts = [" ".join(f"u{k}_{j}_{i}" for i in range(rng.randint(1, 20)))]
            if rng.random() < 0.6:
                whole = rng.choice(shared).split()
                at = rng.randint(0, 4)
                parts.insert(rng.randint(0, 1), " ".join(whole[at : at + rng.randint(8, 30)]))
            blocks.append(" ".join(parts))
        pages.append((k, f"http://h{k % 2}/{k}", blocks))
    got = {r["page_id"]: r["text"] for r in page_text.extract(spark.createDataFrame([(k, u, "<article>" + "".join(f"<p>{b}</p>" for b in bs) + "</article>") for k, u, bs in pages], "page_id long, url string, html string")).collect()}
    stands = collections.defaultdict(set)
    runs = lambda b: [tuple(w[i : i + page_text.RUN]) for w in [b.split()] for i in range(len(w) - page_text.RUN + 1)]
    for k, _, bs in pages:
        for b in bs:
            for x in runs(b):
                stands[k % 2, x].add(k)
    for k, _, bs in pages:
        out = []
        for b in bs:
            gone = {i + d for i, x in enumerate(runs(b)) if len(stands[k % 2, x]) >= max(page_text.PAGES, page_text.SHARE * 20) for d in range(page_text.RUN)}
            out.append(" ".join(w for i, w in enumerate(b.split()) if i not in gone))
        assert got[k] == "\n".join(x for x in out if x)
    assert any(len(x) >= page_text.PAGES for x in stands.values())


def test_phrases_equal_brute_force(spark, edge, none):
    items = [(1, "Beta gamma, delta"), (2, "the of wort the of wort the of wort the of wort"), (3, None), (4, "zzz"), (None, "one")]
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = sorted((r["doc_id"] or 0, r["n_words"], r["n_hit"], r["n_items"], r["items_sha256"]) for r in phrase_index.report(edge, bench).collect())
    want = []
    for d, t, _, _ in EDGE:
        w, hit, ids = words(t), set(), set()
        for i, b in items:
            b = words(b)
            for p in {tuple(b[k : k + 10]) for k in range(max(1, len(b) - 9))} if b else ():
                for k in range(len(w) - len(p) + 1):
                    if tuple(w[k : k + len(p)]) == p:
                        hit |= set(range(k, k + len(p)))
                        ids |= {str(i)} if i is not None else set()
        want.append((d or 0, len(w), len(hit), len(ids), hashlib.sha256(",".join(sorted(ids)).encode()).hexdigest()))
    assert got == sorted(want)
    assert phrase_index.report(none, bench).count() == 0 and phrase_index.report(edge, bench.limit(0)).where("contaminated").count() == 0
    _, matches = phrase_index.search(spark.createDataFrame([(1, "gamma beta delta x")], "doc_id long, text string"), bench.limit(1))
    assert [r["kind"] for r in matches.collect()] == ["proximity"]


def test_lists_intersect_as_brute_force(spark):
    rng = random.Random(5)
    texts = [" ".join(rng.choice("abcdefgh") for _ in range(rng.randint(0, 60))) for _ in range(30)]
    docs = [(None if k == 3 else k, t) for k, t in enumerate(texts)] + [(7, texts[7]), (7, texts[8])]
    items = [(k, " ".join(rng.choice("abcdefgh") for _ in range(n))) for k, n in enumerate((1, 2, 3, 3, 4, 5))] + [(6, texts[1][:60]), (7, "a a"), (8, "zz"), (9, "a zz")]
    schema = "doc_id long, text string"
    rows, matches = phrase_index.search(spark.createDataFrame(docs, schema), spark.createDataFrame(items, "item_id long, text string"), width=4)
    got = {(r["key"], r["at"], tuple(r["phrase"]), r["kind"]) for r in matches.collect()}
    windows = {tuple(b.split()[i : i + 4]) for _, b in items for i in range(max(1, len(b.split()) - 3))}
    n = collections.Counter(x for _, t in docs for x in t.split())
    want = set()
    for k, t in docs:
        w = t.split()
        for p in windows:
            want |= {(k, i, p, "phrase") for i in range(len(w) - len(p) + 1) if tuple(w[i : i + len(p)]) == p}
    assert {x for x in got if x[3] == "phrase"} == want and rows.count() == len(docs)
    near = {x for x in got if x[3] == "proximity"}
    by_key = collections.defaultdict(list)
    for k, t in docs:
        by_key[k].append(t.split())
    for k, at, p, _ in near:  # ties between terms are broken by number, so the rarest word is known up to ties
        assert any(at < len(w) and n[w[at]] == min(n[x] for x in p) and w[at] in p and len(set(p) & set(w[max(at - 3, 0) : at + 4])) >= 0.8 * len(set(p)) for w in by_key[k])
    for k, t in docs:
        w = t.split()
        for p in windows:
            order = sorted(set(p), key=lambda x: n[x])
            if len({n[x] for x in order}) == len(order):
                for i, x in enumerate(w):
                    about = set(w[max(i - 3, 0) : i + 4])
                    if x == order[0] and set(order[:2]) <= about and len(set(p) & about) >= 0.8 * len(order):
                        assert (k, i, p, "proximity") in near or any((k, i - j, p, "phrase") in want for j, y in enumerate(p) if y == x), (k, i, p)
    assert near


def test_languages_are_learned_and_held_out(spark, edge, none, docs):
    df = spark.createDataFrame(docs, SCHEMA).withColumn("held_out", language_bits.is_held_out("doc_id"))
    filters = language_bits.learn(df.where("not held_out"), "text", "lang", "doc_id")
    out = language_bits.identify(df, filters).where("held_out").collect()
    assert sum(r["lang"] == r["lang_pred"] for r in out) >= 0.95 * len(out)
    assert [r["held_out"] for r in df.orderBy("doc_id").limit(5).collect()] == [zlib.crc32(str(i).encode()) % 3 == 1 for i in range(5)]
    got = {r["text"]: (r["lang_pred"], r["score"]) for r in language_bits.identify(edge, filters).collect()}
    assert got[None] == got[""] == got["..."] == ("und", 0.0) and got[LONG][0] != "und"
    empty = language_bits.learn(none, "text", "lang", "doc_id")
    assert language_bits.identify(edge, empty).where("lang_pred <> 'und'").count() == 0 and language_bits.identify(none, filters).count() == 0


def test_languages_equal_brute_force(spark, docs):
    """Plain sets of n-grams instead of the filter."""
    import unicodedata

    def grams(t):
        low = "".join(c.lower() if len(c.lower()) == 1 and unicodedata.category(c)[0] in "LM" else c if unicodedata.category(c)[0] in "LM" else " " for c in f" {t} ")
        low = re.sub(" +", " ", low)
        return [low[i : i + language_bits.N] for i in range(len(low) - language_bits.N + 1)]

    counts = collections.defaultdict(collections.Counter)
    for d, t, lang, _ in docs:
        if t is not None and lang is not None and zlib.crc32(str(d).encode()) % 3 != 1:
            counts[lang].update(grams(t))
    known = {lang: {g for g, n in c.items() if n >= max(2, language_bits.SHARE * c.total())} for lang, c in counts.items()}
    got = {(r["doc_id"], r["text"]): r for r in _identified(spark, docs).collect()}
    for d, t, _, _ in docs:
        if t is None or not re.search(r"[^\W\d_]", t):
            continue
        g = grams(t)
        share = sorted(((sum(x in k for x in g) / len(g), lang) for lang, k in known.items()), reverse=True)
        assert abs(got[d, t]["score"] - share[0][0]) < 2e-3
        assert got[d, t]["lang_pred"] == share[0][1] or share[0][0] - share[1][0] < 2e-3


def _identified(spark, docs):
    df = spark.createDataFrame(docs, SCHEMA)
    return language_bits.identify(df, language_bits.learn(df.where(~language_bits.is_held_out("doc_id")), "text", "lang", "doc_id"))


def test_registered_digests_equal_the_library(spark):
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_proto=piece_bpe.default_model())
    sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
    got = {r["doc_id"]: r for r in piece_bpe.query(spark, SF).collect()}
    rows = duckdb.sql(f"SELECT doc_id, coalesce(text, '') FROM '{SF}/documents.parquet'").fetchall()
    assert len(got) == len(rows)
    for d, t in rows:
        ids = [*sp.encode(t), sp.eos_id()]
        assert (got[d]["n_tokens"], got[d]["ids_sha256"], got[d]["decoded_sha256"]) == (len(ids), sha(" ".join(map(str, ids))), sha(sp.decode(ids)))


def test_false_positives_of_the_language_filter_are_as_assumed():
    rng = np.random.default_rng(1)
    known = rng.integers(0, 2**63, 50_000, dtype=np.uint64) * np.uint64(2) + rng.integers(0, 2, 50_000, dtype=np.uint64)
    filters = language_bits.Filters.build(["a"], [known])
    absent = rng.integers(0, 2**63, 1_000_000, dtype=np.uint64) * np.uint64(2)
    assert filters.languages(known).all() and 0.7 < filters.languages(absent).astype(bool).mean() / filters.rate[0] < 1.4


def test_noise_and_foreign_scripts_leave_the_pipeline(spark, docs):
    rng = random.Random(4)
    noise = []
    for n in (100, 500, 2_000, 10_000):
        for _ in range(4):
            noise += [base64.b64encode(rng.randbytes(n)).decode()[:n], "".join(chr(rng.randrange(0x4E00, 0x9000)) for _ in range(n)), "".join(rng.choice("абвгдежзиклмнопрст ") for _ in range(n)), rng.randbytes(n // 2).hex()]
    rows = docs + [(100_000 + i, t, None, "s") for i, t in enumerate(noise)]
    kept = {r["doc_id"] for r in corpus_pipeline.keep_known_languages(spark, spark.createDataFrame(rows, SCHEMA), SF).collect()}
    assert kept == {d[0] for d in docs if re.search(r"[^\W\d_]", d[1] or "")}


def _classes(rows):
    by = collections.defaultdict(list)
    for d, t, *_ in rows:
        by[t].append(d)
    texts = [t for t in by if t is not None]
    sets = [frozenset(zip(*[w[i:] for i in range(5)], strict=False)) if len(w := words(t)) >= 5 else frozenset([tuple(w)] if w else []) for t in texts]
    parent, links = list(range(len(texts))), collections.Counter()

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in itertools.combinations(range(len(texts)), 2):
        if sets[a] and len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b]):
            links[a] += 1
            links[b] += 1
            parent[root(a)] = root(b)
    ids = collections.defaultdict(list)
    for i, t in enumerate(texts):
        ids[root(i)] += [d for d in by[t] if d is not None]
    return {t: (min(ids[root(i)], default=None), links[i], len(by[t])) for i, t in enumerate(texts)}


def test_jaccard_join_equals_brute_force(spark, edge, none, docs):
    rng = random.Random(3)
    base = [f"b{i}" for i in range(120)]
    near = [(10_000 + k, " ".join(w if rng.random() > 0.012 else f"n{k}" for w in base), "en", "s") for k in range(40)]
    for rows in (EDGE, docs + near):
        got = chosen_path.join(spark.createDataFrame(rows, SCHEMA)).join(spark.createDataFrame(rows, SCHEMA).select("doc_id", "text"), "doc_id").where(F.col("node").eqNullSafe(F.unhex(F.md5(F.col("text").cast("binary"))))).collect()
        want = _classes(rows)
        assert all((r["class_id"], r["n_links"], r["n_copies"]) == want[r["text"]] for r in got if r["text"] is not None)
    every = chosen_path.join(edge).collect()
    assert len(every) == len(EDGE) and [(r["class_id"], r["n_copies"]) for r in every if r["doc_id"] == 2] == [(2, 1)]
    assert chosen_path.join(none).count() == 0
    kept = chosen_path.keep_one(edge).collect()
    assert collections.Counter(r["text"] for r in kept) == {"Alpha beta gamma delta epsilon zeta": 1, None: 2, "": 1, "...": 1, LONG: 1, "one": 1, EDGE[-1][1]: 1}


def test_jaccard_join_of_large_buckets(spark, monkeypatch):
    monkeypatch.setattr(chosen_path, "LIMIT", 8)
    monkeypatch.setattr(chosen_path, "BLOCK_TEXTS", 8)
    rng = random.Random(5)
    base = [f"b{i}" for i in range(150)]
    rows = [(k, " ".join(w if rng.random() > 0.01 else f"n{k}" for w in base), "en", "s") for k in range(60)]
    want = _classes(rows)
    for r in chosen_path.join(spark.createDataFrame(rows, SCHEMA)).collect():
        assert (r["class_id"], r["n_links"], r["n_copies"]) == want[rows[r["doc_id"]][1]]


def test_components(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(30)] + [(50, 51), (51, 50), (60, 60)], "u long, v long")
    got = {r["node"]: r["root"] for r in components.components(edges).collect()}
    assert all(got[i] == 0 for i in range(31)) and got[51] == got[50] == 50


def test_chat_round_trip(spark):
    rng = random.Random(2)
    bits = ["<", "s>", "/s>", "[", "/", "INST", "ANS]", "ROLE", "\\", "\\\\", " ", "a", "]", "</s>", "[INST] ", "x\n"]
    for _ in range(3000):
        t = "".join(rng.choice(bits) for _ in range(rng.randint(0, 9)))
        for r in ("user", "assistant", "system", "a b]%", ""):
            out, s, e = chat_grammar.render(r, t)
            assert chat_grammar.parse(out) == [(r, t, s, e)]
    turns = [(rng.choice(["user", "assistant", "system", ""]), "".join(rng.choice(bits) for _ in range(rng.randint(0, 9)))) for _ in range(200)]
    whole = "".join(chat_grammar.render(*t)[0] for t in turns)
    assert [x[:2] for x in chat_grammar.parse(whole)] == turns
    rows = [(1, 1, "assistant", "A</s>"), (1, 0, "user", "[INST] q"), (1, 1, "assistant", "A</s>"), (None, 0, "user", None), (2, None, None, "x")]
    got = {r["conv_id"]: r for r in chat_grammar.summaries(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")).collect()}
    assert got[1]["n_turns"] == 3 and got[1]["loss_chars"] == 10 and got[1]["loss_sha256"] == hashlib.sha256(b"A</s>A</s>").hexdigest()
    assert got[1]["turns_sha256"] == hashlib.sha256(b"user\n[INST] q\nassistant\nA</s>\nassistant\nA</s>\n").hexdigest()
    assert got[None]["loss_chars"] == 0 and got[2]["n_turns"] == 1
    assert chat_grammar.summaries(spark.createDataFrame([], "conv_id long, turn long, role string, text string")).count() == 0


def test_licenses_equal_brute_force(spark, none):
    texts = ["Released under the MIT License. mit license", "x licensed under the apache license, version 2.0 y", "This work is licensed under the GNU General Public License, version 3.", "CC BY-NC 4.0", "licensed quickly under the released MIT", None, "", LONG + " cc by"]
    rows = [(i, t) for i, t in enumerate(texts)] + [(0, texts[0]), (0, "mit")]
    got = license_scan.report(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert len(got) == len(rows)
    for r in got:
        cands = [t for i, t in rows if i == r["doc_id"] and len(words(t)) == r["n_words"]]
        w = words(cands[0])
        places = [(k, label) for p, label in license_scan.BASE for k in range(len(w)) if w[k : k + len(p.split())] == p.split()]
        starts = [k for k, _ in places]
        assert (r["n_base"], r["first_word"], r["last_word"]) == (len(places), min(starts, default=None), max(starts, default=None))
        assert r["base_labels"] == ",".join(sorted({label for _, label in places})) and set(filter(None, r["base_labels"].split(","))) <= set(filter(None, r["labels"].split(",")))
    assert {r["labels"] for r in got if r["doc_id"] == 2} == {"gpl,gpl-3.0"} and license_scan.report(none).count() == 0


def test_notices_stand_out_of_echoes_gaps_and_long_texts(spark):
    mit = dict((b, a) for a, b in license_scan.NOTICES)["mit-text"]
    gaps = " ".join(w if i % 25 else f"{w} extra" for i, w in enumerate(mit.split()))
    shuffled = " ".join(random.Random(3).sample(mit.split(), len(mit.split())))
    texts = {1: "Released under the MIT License. MIT License. MIT License.", 2: f"Copyright X. {mit.upper()} end", 3: f"a {gaps} b", 4: mit[: len(mit) // 2], 5: shuffled, 6: "released under the new mit license", 7: f"{mit} and then {mit}"}
    df = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    got = {r["doc_id"]: r for r in license_scan.report(df).collect()}
    own = lambda k: set(got[k]["labels"].split(",")) - {"mit"}
    assert own(1) == {"mit-release"} and got[1]["n_base"] == 3 and got[1]["score"] == 1.0
    assert own(2) == {"mit-notice", "mit-text"} and own(7) == own(2) and got[2]["score"] == 1.0
    assert "mit-text" in own(3) and "mit-text" not in own(4) and not own(5) - {""} and not own(6) - {""}
    _, spans = license_scan.scan(df.where("doc_id = 2"))
    assert {(r["first"], r["last"]) for r in spans.where("label = 'mit-text' and cover > 0.9").collect()} == {(2, 1 + len(mit.split()))}


def test_hot_keys_are_joined_apart(spark, monkeypatch):
    monkeypatch.setattr(common, "HOT", 5)
    big = spark.createDataFrame([(k % 3 if k < 40 else k, k) for k in range(60)] + [(None, 99)], "u long, v long")
    small = big.groupBy("u").agg(F.min("v").alias("m"), F.count(F.lit(1)).alias("n")).where("u < 50")
    got = {r["v"]: r["m"] for r in common.join_per_key(big, small, "u", "n", "v").collect()}
    assert got == {v: v % 3 if v < 40 else v if v < 50 else None for v in [*range(60), 99]}
    edges = spark.createDataFrame([(0, i) for i in range(1, 40)] + [(40, i) for i in range(30, 60)], "u long, v long")
    assert {r["root"] for r in components.components(edges).collect()} == {0}
    pages = spark.createDataFrame([(k, "u", "same" * 400) for k in range(30)] + [(k, "u", None) for k in range(30, 60)], "page_id long, url string, html string")
    got = {r["page_id"]: r["refers_to"] for r in web_archive.read(web_archive.write(pages, web_archive.folder(spark))).collect()}
    assert got == {k: 29 if k < 29 else None for k in range(60)}


def test_pipeline_stages_take_clashing_columns_nulls_and_empty_tables(spark, docs):
    rows = [(*d, 1, 2, 3, 4) for d in docs] + [(None, None, None, None, 1, 2, 3, 4), (None, "", "en", "s", 1, 2, 3, 4), (10**6, LONG, "en", "s", 1, 2, 3, 4)]
    df = spark.createDataFrame(rows, SCHEMA + ", score int, lang_pred int, row_key int, node int")
    for name, stage in corpus_pipeline.STAGES[:3]:
        out = stage(spark, df, SF)
        assert out.columns == df.columns and 0 < out.count() <= len(rows), name
        assert stage(spark, df.limit(0), SF).count() == 0
    assert corpus_pipeline.STAGES[3][1](spark, df, SF).count() == len(rows)


def test_planted_pairs_are_caught(spark):
    """Recall over pairs just above the threshold, against brute force."""
    rng = random.Random(21)
    rows = []
    for k in range(400):
        base = [f"p{k}_{i}" for i in range(120)]
        rows.append((2 * k, " ".join(base), "en", "s"))
        at = rng.randrange(10, 100)
        rows.append((2 * k + 1, " ".join(base[:at] + [f"x{k}"] + base[at + rng.randint(0, 7) :]), "en", "s"))
    want = _classes(rows)
    got = {r["doc_id"]: r["n_links"] for r in chosen_path.join(spark.createDataFrame(rows, SCHEMA)).collect()}
    links = sum(v[1] for v in want.values())
    assert links > 500 and sum(got.values()) >= 0.999 * links and all(got[d] <= want[t][1] for d, t, *_ in rows)


def test_fingerprints(spark, edge, none, docs):
    df = spark.createDataFrame(docs, SCHEMA)
    got = {r["doc_id"]: r for r in cws_fingerprints.fingerprints(df, samples=64).collect()}
    order = sorted(docs, key=lambda d: -d[0])
    weight = lambda t: {w: n * max(len(w) - 3, 0.25) for w, n in collections.Counter(re.sub(r"[\n\t\r]", " ", t).lower().split(" ")).items() if w}
    gaps = []
    for k, (d, t, _, _) in enumerate(order):
        nxt = order[(k + 1) % len(order)][1]
        third = len(t) // 3
        edited = t[: len(t) - third] + nxt[:third]
        assert got[d]["n_chars"] == len(t) and got[d]["edited_sha256"] == hashlib.sha256(edited.encode()).hexdigest()
        a, b = weight(t), weight(edited)
        gaps.append(got[d]["near_edited"] - sum(min(a.get(w, 0), b.get(w, 0)) for w in a | b) / sum(max(a.get(w, 0), b.get(w, 0)) for w in a | b))
    assert abs(sum(gaps) / len(gaps)) < 0.02 and max(map(abs, gaps)) < 0.3
    by = collections.defaultdict(set)
    for d, t, _, _ in docs:
        by[t].add(got[d]["fingerprint"])
    assert all(len(v) == 1 for v in by.values())
    assert cws_fingerprints.fingerprints(edge).count() == len(EDGE) and cws_fingerprints.fingerprints(none).count() == 0
    assert cws_fingerprints.fingerprints(edge.where("doc_id = 4")).first()["near_next"] == 1.0


def test_registered_fingerprints_are_near_the_true_likeness(spark, docs):
    got = {r["doc_id"]: r for r in cws_fingerprints.query(spark, SF).collect()}
    order = sorted(docs, key=lambda d: -d[0])
    weight = lambda t: {w: n * max(len(w) - 3, 0.25) for w, n in collections.Counter(re.sub(r"[\n\t\r]", " ", t).lower().split(" ")).items() if w}
    gaps, spread = [], []
    for k, (d, t, _, _) in enumerate(order):
        nxt = order[(k + 1) % len(order)][1]
        third = len(t) // 3
        for column, other in (("near_edited", t[: len(t) - third] + nxt[:third]), ("near_next", nxt)):
            a, b = weight(t), weight(other)
            true = sum(min(a.get(w, 0), b.get(w, 0)) for w in a | b) / max(1e-9, sum(max(a.get(w, 0), b.get(w, 0)) for w in a | b))
            gaps.append(got[d][column] - true)
            spread.append(true * (1 - true))
    assert cws_fingerprints.SAMPLES >= 64 and {len(r["fingerprint"]) for r in got.values()} == {4 * cws_fingerprints.SAMPLES}
    rms = (sum(g * g for g in gaps) / len(gaps)) ** 0.5
    assert abs(sum(gaps) / len(gaps)) < 0.02 and rms < 1.3 * (sum(spread) / len(spread) / 64) ** 0.5 and max(map(abs, gaps)) < 0.3


def test_fingerprints_over_several_runs(spark, docs, monkeypatch):
    one = {r["doc_id"]: r for r in cws_fingerprints.fingerprints(spark.createDataFrame(docs, SCHEMA)).collect()}
    monkeypatch.setattr(cws_fingerprints, "RUN_ROWS", 20)
    many = {r["doc_id"]: r for r in cws_fingerprints.fingerprints(spark.createDataFrame(docs, SCHEMA)).collect()}
    assert one == many


def test_pipeline_equals_its_stages_by_brute_force(spark, docs):
    got = {r["doc_id"]: r for r in corpus_pipeline.run(spark, SF).collect()}
    lettered = [d for d in docs if re.search(r"[^\W\d_]", d[1] or "")]
    classes = _classes(lettered)
    kept = [d for d in lettered if classes[d[1]][0] == d[0]]
    items = [words(t) for (t,) in duckdb.sql(f"SELECT text FROM '{SF}/benchmark.parquet'").fetchall()]
    grams = {tuple(b[k : k + 10]) for b in items if b for k in range(max(1, len(b) - 9))}
    lens = {len(g) for g in grams}
    clean = [d for d in kept if not any(tuple(w[k : k + n]) in grams for w in [words(d[1])] for n in lens for k in range(len(w) - n + 1))]
    coder = piece_bpe.Coder(piece_bpe.default_model())
    assert set(got) == {d[0] for d in clean}
    assert all(got[d]["piece_ids"] == [*coder.encode(t), 2] and got[d]["round_trip"] == ("▁" not in t) for d, t, _, _ in clean)

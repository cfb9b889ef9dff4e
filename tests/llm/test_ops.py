"""Each operator against SQL, brute force or an exact round trip, and on awkward rows."""

import base64
import hashlib
import random
import zlib

import numpy as np
import pandas as pd
import pytest
import xxhash
from pyspark.sql import functions as F

from gleaner.llm import backoff, chat, decontaminate, interleave, lines, mainbody, mixing, queries, simhash, sql, toxicity, warc

SF = "/root/testdata/sf0.001"
DOC = "doc_id long, text string, lang string, source string, n_chars long, items string, path string, k string"


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls in every column, empty and very long texts, ties, repeated rows, extra columns with clashing names."""
    long = " ".join(f"w{i % 997}" for i in range(60_000))
    rows = [(1, "Hello big WORLD and more words here today", "en", "b", 5, "x", "y", "z"), (1, "Hello big WORLD and more words here today", "en", "b", 5, "x", "y", "z"), (2, None, None, None, None, None, None, None), (3, "", "en", "a", 0, "", "", ""), (4, "   \t ", "en", None, 3, "x", "y", "z"), (5, long, "en", "b", 9, "x", "y", "z"), (None, "no id at all", "en", "a", 9, "x", "y", "z"), (7, "hello big world and more words here today", "en", "c", 5, "x", "y", "z")]
    return spark.createDataFrame(rows, DOC)


@pytest.mark.parametrize("name", sorted(sql.ORACLES))
def test_query_agrees_with_sql(same, name):
    same(queries.QUERIES[name], sql.ORACLES[name])


def rows_of(df):
    return [r.asDict(recursive=True) for r in df.collect()]


def test_op1_round_trip(spark):
    got = {r["doc_id"]: r for r in rows_of(queries.op1_media_sequences(spark, SF))}
    docs = spark.read.parquet(f"{SF}/documents.parquet").collect()
    assert len(got) == len(docs)
    for d in docs:
        data = d["text"].encode()
        padded = data.ljust(max(64, -(-len(data) // 64) * 64), b"\0")
        png = interleave.png_of(padded)
        r = got[d["doc_id"]]
        assert (r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"], r["media_bytes"], r["media_sha256"]) == (len(data), len(padded), hashlib.sha256(padded).hexdigest(), zlib.crc32(padded[-64:]), len(png), hashlib.sha256(png).hexdigest())
        assert interleave.samples_of(png) == padded


def test_op1_sequences_keep_order_and_captions(spark):
    page = "<p>One</p><figure><img src='sha256:ab'><figcaption>The &amp; caption</figcaption></figure><p>Two<script>no</script></p><img src=x alt=side>"
    pages = spark.createDataFrame([(1, page, "extra"), (2, None, None)], "page_id long, html string, items string")
    seqs = interleave.parse_sequences(pages)
    got = {r["page_id"]: r["items"] for r in rows_of(seqs)}
    assert [(x["kind"], x["text"], x["ref"], x["caption"]) for x in got[1]] == [("text", "One", None, None), ("img", None, "sha256:ab", "The & caption"), ("text", "Two", None, None), ("img", None, "x", "side")]
    assert got[2] == []
    media = spark.createDataFrame([("ab", 7)], "digest string, payload_bytes long")
    back = interleave.reassemble(interleave.resolve(seqs, media).where("page_id = 1"), "page_id", ["kind", "text", "caption", "payload_bytes"])
    assert [(x["pos"], x["payload_bytes"], x["caption"]) for x in rows_of(back)[0]["items"]] == [(0, None, None), (1, 7, "The & caption"), (2, None, None), (3, None, "side")]


def plain_print(text):
    words = (text or "").encode().lower().split()
    grams = [b" ".join(words[i : i + 3]) for i in range(max(1, len(words) - 2))] if words else []
    hs = [xxhash.xxh64_intdigest(g, 42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))


def components_of(prints):
    ids = sorted(prints)
    root = {i: i for i in ids}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for a in ids:
        for b in ids:
            if a < b and (prints[a] ^ prints[b]).bit_count() <= 2:
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return {i: find(i) for i in ids}


def test_op2_matches_brute_force(spark):
    got = {r["doc_id"]: r for r in rows_of(queries.op2_simhash(spark, SF))}
    prints = {d["doc_id"]: plain_print(d["text"]) for d in spark.read.parquet(f"{SF}/documents.parquet").collect()}
    assert {i: r["fingerprint"] for i, r in got.items()} == {i: f"{p:016x}" for i, p in prints.items()}
    assert {i: r["component_id"] for i, r in got.items()} == components_of(prints)


@pytest.mark.parametrize("hot", [10**9, 40])
def test_op2_links_planted_chains_also_in_hot_buckets(spark, monkeypatch, hot):
    monkeypatch.setattr(simhash, "HOT", hot)
    r = random.Random(3)
    prints = {}
    for c in range(60):
        p = r.getrandbits(64)
        for j in range(6):
            prints[c * 10 + j] = p
            p ^= 1 << r.randrange(64) | 1 << r.randrange(64)
    signed = [(i, p - (1 << 64) if p >> 63 else p) for i, p in prints.items()]
    groups = spark.createDataFrame(signed, "k long, w0 long").groupBy("w0").agg(F.min("k").alias("id"))
    parts = {x["node"]: x["component"] for x in simhash.components(simhash.links(groups, simhash.CLOSE, 20)).collect()}
    reps = {}
    for i, p in sorted(prints.items()):
        reps.setdefault(p, i)
    assert {i: parts.get(reps[p], reps[p]) for i, p in prints.items()} == components_of(prints)


def test_gray_index_finds_every_pair():
    codes = np.unique(np.random.default_rng(1).integers(0, 1 << 16, 900).astype(np.uint64))
    index = simhash.GrayIndex(codes, 16)
    got = {frozenset((int(index.order[a]), int(index.order[b]))) for x, y in index.pairs(2) for a, b in zip(x, y, strict=True)}
    want = {frozenset((i, j)) for i in range(len(codes)) for j in range(i) if int(codes[i] ^ codes[j]).bit_count() <= 2}
    assert got == want and want


def test_near_copies_of_08_go_and_clean_documents_stay(spark):
    r = random.Random(9)
    word = lambda: "".join(r.choice("abcdefgh") for _ in range(6))
    rows, kept = [], set()
    for i in range(120):
        base = [word() for _ in range(200)]
        near = list(base)
        near[r.randrange(200)] = word()
        near[r.randrange(200)] = word()
        rows += [(3 * i, " ".join(base)), (3 * i + 1, " ".join(near)), (3 * i + 2, " ".join(word() for _ in range(200)))]
        kept |= {3 * i, 3 * i + 2}
    got = {x["doc_id"] for x in simhash.one_each(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert kept <= got and len(got - kept) <= 3


def test_op4_archives_hold_a_dictionary_and_single_frames(spark, tmp_path):
    pages = spark.read.parquet(f"{SF}/pages.parquet").select("page_id", "url", "html")
    more = spark.createDataFrame([(10**6, None, None), (10**6 + 1, "http://x/ y", ""), (10**6 + 2, "u", "same\r\n\r\n"), (10**6 + 3, "u", "same\r\n\r\n")], "page_id long, url string, html string")
    manifest = warc.write_archives(pages.union(more), directory=f"file://{tmp_path}/w")
    files = [r["path"] for r in manifest.collect()]
    for f in files:
        data = open(f.removeprefix("file://"), "rb").read()
        assert data[:4] == b"\x5d\x2a\x4d\x18" and int.from_bytes(data[4:8], "little") > 0
    got = {r["page_id"]: r for r in rows_of(warc.read_archives(manifest))}
    assert got[10**6]["refers_to"] == 10**6 + 1 and got[10**6]["payload_bytes"] == 0
    assert (got[10**6 + 2]["record_type"], got[10**6 + 2]["refers_to"], got[10**6 + 3]["record_type"]) == ("revisit", 10**6 + 3, "response")
    assert got[10**6 + 3]["payload_digest"] == base64.b32encode(hashlib.sha1(b"same\r\n\r\n").digest()).decode()
    assert warc.read_archives(warc.write_archives(pages.limit(0))).count() == 0


def test_op5_spans_and_documents(spark):
    bench = spark.createDataFrame([(1, "a b c d e f g h i j k l"), (2, "Short ONE"), (3, None), (4, "...")], "item_id long, text string")
    docs = spark.createDataFrame([(1, "x, A b-c d e f g h i j K l! y short", "q"), (2, "very short one. Yes", "q"), (3, None, None), (4, "a b c d e f g h i", "q")], "doc_id long, text string, words string")
    got = {r["doc_id"]: r for r in rows_of(decontaminate.marked(docs, bench))}
    assert got[1]["spans"] == [{"start": 1, "end": 13}] and got[1]["items"] == ["1"] and got[2]["spans"] == [{"start": 1, "end": 3}]
    assert got[3]["n_words"] == 0 and got[4]["spans"] == []
    assert {r["doc_id"] for r in decontaminate.clean_documents(docs, bench).collect()} == {3, 4}
    assert {r["doc_id"]: r["text"] for r in decontaminate.without_spans(docs, bench).collect()} == {1: "x, y short", 2: "very Yes", 3: None, 4: "a b c d e f g h i"}
    assert decontaminate.marked(docs, bench.limit(0)).where("size(spans) > 0").count() == 0


def test_op6_held_out_accuracy():
    import duckdb

    rows = duckdb.sql("select doc_id, text, toxic from '/root/testdata/sf0.1/documents.parquet' join '/root/testdata/sf0.1/labels.parquet' using (doc_id) order by doc_id").fetchall()
    out = [zlib.crc32(str(i).encode()) % 3 == 1 for i, _, _ in rows]
    model = toxicity.fit([r[1] for r, o in zip(rows, out, strict=True) if not o], [r[2] for r, o in zip(rows, out, strict=True) if not o])
    test = [(r[2], model.score(r[1])) for r, o in zip(rows, out, strict=True) if o]
    found, false = np.mean([s >= 0.7 for y, s in test if y]), np.mean([s >= 0.7 for y, s in test if not y])
    assert found > 0.8 and false < 0.02
    assert 0 <= model.score(None) == model.score("") <= 1


def test_op6_one_class_and_query(spark):
    assert toxicity.fit([], []).score("x") == 0.5 and toxicity.fit(["a"], [1]).score("x") > 0.5
    got = rows_of(queries.op6_toxicity(spark, SF))
    assert len(got) == 200 and all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 3 == 1) and r["predicted"] == (r["score"] >= 0.7) for r in got)


def test_op7_runs_are_levelled(spark):
    store = lines.LineRuns(spark, fanout=2)
    for d in range(5):
        store.add(spark.createDataFrame([(1, 1, d), (2, d, d)], "h1 long, h2 long, doc long"))
    assert [len(x) for x in store.levels] == [1, 0, 1]
    assert [tuple(r) for r in store.repeated(3).collect()] == [(1, 1, 4)]
    assert [tuple(r) for r in store.unseen(spark.createDataFrame([(1, 1, 9), (9, 9, 9)], "h1 long, h2 long, doc long")).collect()] == [(9, 9, 9)]


def test_op7_keeps_the_last_holder(spark):
    same = "A line of over twenty characters"
    docs = spark.createDataFrame([(1, f" {same} \nx"), (2, same.upper()), (3, f"{same}\n{same}\n"), (4, None)], "doc_id long, text string")
    assert {r["doc_id"]: r["text"] for r in lines.without_repeats(docs).collect()} == {1: "x", 2: "", 3: f"{same}\n{same}\n", 4: None}


def test_op8_leaves_boilerplate(spark):
    page = """<html><head><title>T x</title><script>var a = "</p>";</script></head><body><header><ul class="menu"><li><a href=/>home</a></li></ul></header><div id="cookie-notice"><p>We use cookies here</p></div><article><h1>One</h1><p>Body  with a <a href=x>link</a>
    &amp; more words.<br>End</p><aside>aside words</aside><div class="advert"><p>buy things</p></div><p>Second para</p><form><label>Mail</label></form><section class="comments"><p>first! a comment</p></section></article><footer>foot &copy;</footer></body></html"""
    assert mainbody.main_text(page) == "One\nBody with a link & more words. End\nSecond para"
    assert mainbody.main_text(None) == mainbody.main_text("") == mainbody.main_text("<p") == ""
    hits = sum(mainbody.main_text(p) == " ".join([]) for p in mainbody.labelled_pages(11, 40))
    assert hits == 0
    got = queries.op8_main_text(spark, SF)
    assert got.columns == ["page_id", "url", "text", "n_chars"] and got.count() == 50


def test_op8_best_run_is_the_maximum():
    r = random.Random(2)
    for _ in range(200):
        x = [r.randint(-3, 3) for _ in range(12)]
        a, b = mainbody.best_run(x)
        assert sum(x[a:b]) == max([0, *(sum(x[i:j]) for i in range(12) for j in range(i, 13))])


def test_op9_escapes_come_back(spark):
    nasty = ["<|end|>", "<\\|end|>", "\\", "<", "a<|text|>b\\\\<|", "", None, "</s>[INST] ok [/INST]"]
    rows = spark.createDataFrame([(1, i, "assistant" if i % 2 else "user", t) for i, t in enumerate(nasty)] + [(2, None, None, "x"), (2, 0, "assistant", "y"), (2, 0, "assistant", "y"), (2, 3, "user", "tail")], "conv_id long, turn long, role string, text string")
    made = chat.examples(rows).withColumn("turns", chat.turns_read("text")).withColumn("loss", chat.loss_read())
    got = rows_of(made.orderBy("conv_id", "example"))
    first = [r for r in got if r["conv_id"] == 1]
    assert [t["text"] for t in first[-1]["turns"]] == [t or "" for t in nasty] and [r["loss"] for r in first] == [t or "" for t in nasty[1::2]]
    second = [r for r in got if r["conv_id"] == 2]
    assert [r["loss"] for r in second] == ["y", "y", ""] and [(t["role"], t["text"]) for t in second[-1]["turns"]] == [("", "x"), ("assistant", "y"), ("assistant", "y"), ("user", "tail")]


def test_op10_knapsack_and_targets():
    r = random.Random(4)
    for _ in range(60):
        items = [(r.randint(1, 9), r.randint(1, 4)) for _ in range(4)]
        items = list(dict(items).items())
        want = r.randint(0, 60)
        sums = {0}
        for k, n in items:
            sums = {s + k * c for s in sums for c in range(n + 1)}
        got = mixing.knapsack(items, want)
        assert abs(sum(k * n for k, n in got.items()) - want) == min(abs(s - want) for s in sums) and all(n <= dict(items)[k] for k, n in got.items())
    assert mixing.targets_of([10, 100, 100], [5, 2, 1], 210) == [30.0, 120.0, 60.0]
    assert mixing.targets_of([0, 5], [5, 2], 5) == [0.0, 5.0]


def test_op10_sums_meet_targets(spark):
    got = pd.DataFrame(rows_of(queries.op10_mix(spark, SF)))
    again = pd.DataFrame(rows_of(queries.op10_mix(spark, SF)))
    assert got.sort_values("doc_id").reset_index(drop=True).equals(again.sort_values("doc_id").reset_index(drop=True))
    assert (got["taken"] <= 3 * got["size"]).all() and len(got) == 200
    docs = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "source").toPandas()
    for _, g in got.merge(docs).groupby("source"):
        target, total = round(g["target"].iloc[0]), g["size"].sum()
        sums = {0}
        for n in g["size"]:
            sums |= {x + n for x in sums}
        assert abs(g["taken"].sum() - target) == min(abs(x + target // total * total - target) for x in sums)


def test_op10_bins_choose_the_exact_count(spark, monkeypatch):
    monkeypatch.setattr(mixing, "BIN", 8)
    docs = spark.createDataFrame([(i, "a b c", "s" if i % 3 else None) for i in range(500)], "doc_id long, text string, source string")
    got = pd.DataFrame(rows_of(mixing.mix(docs)))
    by = got.groupby(got["source"].fillna("-")).apply(lambda g: ((g["size"] * g["times"]).sum(), g["target"].iloc[0]))
    assert all(abs(a - t) <= 3 for a, t in by)


def test_awkward_rows(spark, odd):
    n = odd.count()
    bench = spark.createDataFrame([(1, "hello big world")], "item_id long, text string")
    labels = spark.createDataFrame([(1, 0), (None, 1), (7, None)], "doc_id long, toxic int")
    assert simhash.classes(odd).count() == backoff.score(odd).count() == decontaminate.marked(odd, bench).count() == mixing.mix(odd).count() == n
    assert lines.without_repeats(odd).columns == decontaminate.clean_documents(odd, bench).columns == toxicity.without_toxic(odd, labels).columns == simhash.one_each(odd).columns == odd.columns
    assert lines.without_repeats(odd).count() == n and decontaminate.clean_documents(odd, bench).count() == n - 3
    sizes = {r["doc_id"]: r for r in backoff.score(odd).collect()}
    assert sizes[2]["n_tokens"] == 0 and sizes[2]["mean_log_score"] is None and sizes[None]["n_tokens"] == 4
    kept = [r["doc_id"] for r in simhash.one_each(odd).collect()]
    assert 7 not in kept and None in kept and kept.count(1) == 2


def test_empty_tables(spark, odd):
    none, bench = odd.limit(0), spark.createDataFrame([], "item_id long, text string")
    for df in (simhash.classes(none), backoff.score(none), decontaminate.marked(none, bench), lines.without_repeats(none), mixing.mix(none), toxicity.without_toxic(none, spark.createDataFrame([], "doc_id long, toxic int"))):
        assert df.count() == 0


def test_backoff_across_batches_and_buckets(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    whole = {r["doc_id"]: r["log_score"] for r in backoff.score(docs, order=3).collect()}
    cut = {r["doc_id"]: r["log_score"] for r in backoff.score(docs, order=3, bucket_grams=5000, batch_tokens=2000).collect()}
    assert whole.keys() == cut.keys() and all(abs(whole[i] - cut[i]) < 1e-6 for i in whole)


def test_backoff_refuses_answers_for_other_rows():
    row = backoff.encode([1, 2], ["a b a b", "b a"], 0)
    other = backoff.encode([2, 1], ["b a", "a b a b"], 0)
    asked = np.unique(backoff.asked_of(*backoff.grams_of(row, 2)[:2], 40))
    piece = {"bucket": 0, "seal": backoff.seal(row), "wide": False, "totals": backoff.packed(np.ones(len(asked), np.int32))}
    sizes, sums = backoff.scored(row | {"answers": [piece]}, 2, 0.4, 2, 6, 40)
    assert list(sizes) == [4, 2] and np.isclose(sums[1], 2 * np.log(1 / 6) + np.log(0.4))
    with pytest.raises(ValueError, match="not for this batch"):
        backoff.scored(other | {"answers": [piece]}, 2, 0.4, 2, 6, 40)


def test_pipeline_stages(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    for name, stage in queries.STAGES:
        out = stage(spark, docs, SF)
        if name != "mixing":
            assert out.columns == docs.columns
        assert out.count() <= docs.count()
        docs = out
    assert {"copies", "target"} <= set(docs.columns) and docs.where("copies < 1").count() == 0
    found = {r["doc_id"] for r in queries.pipeline(spark, SF).collect()}
    assert found == {r["doc_id"] for r in docs.collect()}


def similarity(a, b):
    return len(a & b) / len(a | b) if a | b else 1.0


def shingles_of(text):
    words = (text or "").lower().split()
    return {" ".join(words[i : i + 5]) for i in range(max(1, len(words) - 4))} if words else set()


def test_near_copies_are_settled_by_exact_similarity(spark):
    """Pairs from 0.70 to 0.92, short and long, with repeated shingles: links at 0.8 or more and nothing else."""
    r = random.Random(21)
    word = lambda: "".join(r.choice("abcdefghijkl") for _ in range(7))
    texts = {}
    for i in range(160):
        base = [word() for _ in range(r.choice([12, 60, 200]))]
        near = list(base)
        for _ in range(max(1, len(base) // r.choice([40, 50, 60, 80]))):
            near[r.randrange(len(near))] = word()
        if i % 4 == 0:
            near += near[:20] * 3
        texts[2 * i], texts[2 * i + 1] = " ".join(base), " ".join(near)
    sets = {i: shingles_of(t) for i, t in texts.items()}
    want = {i for i in texts if i % 2 == 0 or similarity(sets[i], sets[i - 1]) < 0.8}
    assert 20 < len(texts) - len(want) < 140
    got = {x["doc_id"] for x in simhash.one_each(spark.createDataFrame(list(texts.items()), "doc_id long, text string")).collect()}
    assert want <= got and len(got - want) <= 1


@pytest.mark.parametrize("room", [2_000_000, 20_000])
def test_a_large_loose_class_is_split_by_exact_similarity(spark, monkeypatch, room):
    monkeypatch.setattr(simhash, "ROOM", room)
    r = random.Random(5)
    word = lambda: "".join(r.choice("abcdefgh") for _ in range(6))
    base = [word() for _ in range(120)]
    texts = {}
    for i in range(90):
        mine = list(base)
        for _ in range(r.randrange(1, 7)):
            mine[r.randrange(120)] = word()
        texts[i] = " ".join(mine)
    sets = {i: shingles_of(t) for i, t in texts.items()}
    root = {i: i for i in texts}
    for a in texts:
        for b in range(a):
            if similarity(sets[a], sets[b]) >= 0.8 and root[a] != root[b]:
                x, y = sorted((root[a], root[b]))
                root = {i: x if c == y else c for i, c in root.items()}
    rows = spark.createDataFrame(list(texts.items()), "g long, t string")
    loose = spark.createDataFrame([(i, 0) for i in texts], "node long, component long")
    edges = simhash.similar(rows, loose, simhash.SIMILAR)
    assert all(similarity(sets[e["a"]], sets[e["b"]]) >= 0.8 for e in edges.collect())
    parts = {x["node"]: x["component"] for x in simhash.components(edges).collect()}
    assert {i: parts.get(i, i) for i in texts} == root and 1 < len(set(root.values())) < 80


@pytest.mark.parametrize("work", [1 << 30, 1 << 16])
def test_op10_fits_documents_beyond_the_reach(monkeypatch, work):
    monkeypatch.setattr(mixing, "WORK", work)

    def miss(counts, target):
        copies, extra = mixing.fitted(counts, target)
        assert all(0 <= n <= counts[k] for k, n in extra.items())
        return abs(copies * sum(k * n for k, n in counts.items()) + sum(k * n for k, n in extra.items()) - target)

    assert miss({100_000: 1, 80_000: 1}, 170_000) == 10_000
    assert miss({200_000: 1, **dict.fromkeys(range(451, 551), 1)}, 150_000) == 50_000
    assert miss({70_000: 3, 90_000: 2, 110_001: 1}, 250_000) == 0
    r = random.Random(8)
    for _ in range(20):
        counts = {r.randint(70_000, 300_000): r.randint(1, 2) for _ in range(7)}
        target = r.randint(1, sum(k * n for k, n in counts.items()) - 1)
        sums = {0}
        for k, n in counts.items():
            sums = {s + k * c for s in sums for c in range(n + 1)}
        best = min(abs(s - target) for s in sums)
        assert miss(counts, target) <= best + (0 if work == 1 << 30 else 20_000)

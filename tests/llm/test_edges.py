"""Rows that share ids, hot and empty inputs, clashing names, and each stage of the pipeline against a plain version."""

import base64
import hashlib
import random
import re
import time
from collections import Counter, defaultdict
from html.parser import HTMLParser

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from gleaner.llm import backoff, chat, common, decontaminate, interleave, lines, mainbody, mixing, queries, simhash, toxicity, warc

SF = "/root/testdata/sf0.001"
PASSAGE = "alpha beta gamma delta epsilon zeta eta theta iota kappa"


def rows_of(df):
    return [r.asDict(recursive=True) for r in df.collect()]


# Rows are told by their place, not their id.


def test_rows_that_share_an_id_are_cleaned_apart(spark):
    docs = spark.createDataFrame([(1, f"so {PASSAGE} end"), (1, "a clean row of the same id"), (None, PASSAGE), (None, "a clean row without id"), (3, PASSAGE), (3, PASSAGE)], "doc_id long, text string")
    bench = spark.createDataFrame([(9, PASSAGE)], "item_id long, text string")
    assert sorted(r["text"] for r in rows_of(decontaminate.clean_documents(docs, bench))) == ["a clean row of the same id", "a clean row without id"]
    assert [r["text"] for r in rows_of(decontaminate.without_spans(docs.limit(1), bench))] == ["so end"]
    found = rows_of(decontaminate.marked(docs, bench))
    assert sorted((str(r["doc_id"]), len(r["spans"])) for r in found) == [("1", 0), ("1", 1), ("3", 1), ("3", 1), ("None", 0), ("None", 1)]


def test_near_dedup_keeps_other_texts_of_a_dropped_id(spark):
    r = random.Random(1)
    base = " ".join(f"w{r.randrange(10**6)}" for _ in range(80))
    other = " ".join(f"w{r.randrange(10**6)}" for _ in range(80))
    docs = spark.createDataFrame([(1, base), (2, base), (2, other), (None, base)], "doc_id long, text string")
    assert sorted((str(x["doc_id"]), x["text"] == base) for x in rows_of(simhash.one_each(docs))) == [("1", True), ("2", False), ("None", True)]


def test_a_mix_of_repeated_rows_gives_each_row_its_copies(spark):
    docs = spark.createDataFrame([(1, "a b c d e", "en", "s", 9, 7)] * 14 + [(i, " ".join(["x"] * 9), "en", "t", 9, 7) for i in range(20)], "doc_id long, text string, lang string, source string, n_chars long, copies int")
    plan = rows_of(mixing.mix(docs))
    assert len(plan) == 34
    got = rows_of(queries.stage_mix(spark, docs, SF))
    assert {r["copies"] for r in got} == {7} and Counter(r["doc_id"] for r in got)[1] <= 14
    for source in "st":
        words = sum(r["mix_copies"] * r["size"] for r in got if r["source"] == source)
        assert words == sum(r["times"] * r["size"] for r in plan if r["source"] == source)
        assert abs(words - next(r["target"] for r in got if r["source"] == source)) <= 5


def test_mix_counts_run_out_within_repeated_rows(spark, monkeypatch, tmp_path):
    monkeypatch.setattr(mixing, "BIN", 4)
    docs = spark.createDataFrame([(1, "a b c", "s")] * 700 + [(i, "a b c", "s") for i in range(2, 40)] + [(5, "q " * 600, "z")], "doc_id long, text string, source string").repartition(5)
    got = rows_of(mixing.mix(docs, weights=(1.0, 1.0)))
    assert len(got) == 739
    taken = sum(r["times"] * r["size"] for r in got if r["source"] == "s")
    assert abs(taken - next(r["target"] for r in got if r["source"] == "s")) <= 2
    assert max(r["times"] for r in got if r["source"] == "s") - min(r["times"] for r in got if r["source"] == "s") <= 1


def test_row_keys_are_places_in_files(spark, tmp_path):
    spark.range(1000).repartition(3).write.parquet(f"{tmp_path}/t")
    scan = spark.read.parquet(f"{tmp_path}/t")
    assert common.plain_scan(scan) and common.plain_scan(scan.where("id > 3").select("id")) and not common.plain_scan(scan.groupBy("id").count())
    for df in (scan, scan.join(spark.range(5), "id", "left_anti")):
        keyed = common.rowed(df)
        assert keyed.select(*common.ROW).distinct().count() == df.count()


def test_a_cluster_without_a_shared_folder_is_refused():
    class Context:
        master = "spark://host:7077"

        def getCheckpointDir(self):
            return None

    class Session:
        sparkContext = Context()

        class conf:
            @staticmethod
            def get(name, default):
                return default

    with pytest.raises(ValueError, match="checkpoint"):
        common.shared_dir(Session())


# Media, archives, pages.


def parsed(page):
    return [(x["kind"], x["text"] or x["ref"], x["caption"]) for x in interleave.parse_items(page)]


def test_captions_stay_with_their_media():
    assert parsed("<figure><figcaption>Before</figcaption><img src=a></figure>") == [("img", "a", "Before")]
    assert parsed("<figure><img src=a><img src=b alt=x><figcaption><p>One</p><p>Two</p></figcaption></figure><p>T</p>") == [("img", "a", "One Two"), ("img", "b", "One Two"), ("text", "T", None)]
    assert parsed("<figure><figcaption>Alone</figcaption></figure>") == [("text", "Alone", None)]
    assert parsed("<figure><img src=a><figure><img src=b><figcaption>In</figcaption></figure><figcaption>Out</figcaption></figure>") == [("img", "a", "Out"), ("img", "b", "In")]
    assert parsed("<figure><img src=a><figcaption>open") == [("img", "a", "open")]


def test_references_and_silent_elements():
    page = "<title>t</title><noscript><img src=n></noscript><template>x</template><img data-src=d><img srcset='s 1x, t 2x'><video poster=p src=v></video><object data=o></object><img>"
    assert parsed(page) == [("img", "d", None), ("img", "s", None), ("video", "v", None), ("poster", "p", None), ("object", "o", None)]


def test_sequences_keep_clashing_columns_and_null_rows(spark):
    pages = spark.createDataFrame([(1, "<img src='sha256:ab'>", "i", "t", "d", 5), (None, None, None, None, None, None)], "page_id long, html string, items string, text string, digest string, payload_bytes int")
    media = spark.createDataFrame([("ab", 7)], "digest string, payload_bytes long")
    got = rows_of(interleave.resolve(interleave.parse_sequences(pages), media).orderBy("page_id"))
    assert len(got) == 2 and len(set(got[0])) == len(got[0])
    assert (got[1]["items_in"], got[1]["text_in"], got[1]["digest_in"], got[1]["payload_bytes_in"], got[1]["payload_bytes"], got[1]["kind"]) == ("i", "t", "d", 5, 7, "img")
    assert got[0]["kind"] is None


def test_one_response_a_payload_whatever_the_ids(spark):
    big = (1 << 60) + 1
    rows = [(None, "u", "same"), (3, "u", "same"), (3, "v", "same"), (2, "u", "same"), (None, "a", "other"), (None, "b", "other"), (big, "u", "big"), (big + 1, "u", "big"), (8, None, None)]
    got = rows_of(warc.read_archives(warc.write_archives(spark.createDataFrame(rows, "page_id long, url string, html string"))))
    by = defaultdict(list)
    for r in got:
        by[r["payload_digest"]].append((r["page_id"], r["record_type"], r["refers_to"]))
    key = lambda s: base64.b32encode(hashlib.sha1(s).digest()).decode()
    assert sorted(by[key(b"same")], key=str) == [(2, "revisit", 3), (3, "response", None), (3, "revisit", 3), (None, "revisit", 3)]
    assert sorted(x[1:] for x in by[key(b"other")]) == [("response", None), ("revisit", None)]
    assert sorted(by[key(b"big")]) == [(big, "revisit", big + 1), (big + 1, "response", None)] and by[key(b"")] == [(8, "response", None)]


def test_a_small_archive_has_a_dictionary_of_its_own_bytes(spark, tmp_path):
    rows = spark.createDataFrame([(1, "u", "a payload"), (2, "u", "another payload")], "page_id long, url string, html string")
    manifest = warc.write_archives(rows, directory=f"file://{tmp_path}/w")
    for r in manifest.collect():
        head = open(r["path"].removeprefix("file://"), "rb").read(8)
        assert int.from_bytes(head[4:], "little") > 0
    assert {r["payload_bytes"] for r in warc.read_archives(manifest).collect()} == {9, 15}
    assert sum(map(len, warc.pieces_of(bytes(10**6)))) == warc.SAMPLE_BYTES


def words(n, p="w"):
    return " ".join(f"{p}{i}" for i in range(n))


ARTICLE = "<h1>Title</h1>" + "".join(f"<p>{words(40, p)}.</p>" for p in "abc")
TEXT = "Title\n" + "\n".join(f"{words(40, p)}." for p in "abc")


@pytest.mark.parametrize(
    "page",
    [
        "<div>" + "".join(f"<li><a href=/>item{i}</a></li>" for i in range(8)) + f"</div><div>{ARTICLE}</div><div>all rights reserved by someone somewhere</div>",
        "<div class=qq><ul>" + "".join(f"<li><a href=/>it{i}</a></li>" for i in range(12)) + f"</ul></div><div>{ARTICLE}</div>",
        f"<article>{ARTICLE}<div class=werbung><p>{words(20)}.</p></div></article><div id=fusszeile>{words(20)}.</div>",
        f"<body class='no-sidebar has-footer'><div class='sidebar-left'><div>{ARTICLE}</div><div class=sidebar>{words(9)}</div></div>",
        f"<article><h1>Title</h1><aside>{words(80)}.</aside>{ARTICLE[14:]}<footer>by someone</footer></article>",
        f"<header><h1>Site</h1></header><article><header>{ARTICLE[:14]}</header>{ARTICLE[14:]}</article><section id=comments>{ARTICLE[14:] * 3}</section>",
    ],
)
def test_op8_region_without_boilerplate(page):
    assert mainbody.main_text(f"<html>{page}</html>") == TEXT


def test_op8_takes_time_linear_in_depth():
    for page in ("<div>" * 100_000 + words(50) + ".", "<p>" * 100_000 + words(50) + ".", "</div>" * 100_000):
        t = time.time()
        mainbody.main_text(page)
        assert time.time() - t < 2


class Plain(HTMLParser):
    """The article element's blocks, by a parser of its own."""

    def __init__(self):
        super().__init__()
        self.on, self.blocks = 0, [""]

    def handle_starttag(self, tag, attrs):
        self.on += tag == "article"
        self.handle_data(" ") if tag == "br" else None if tag == "b" else self.blocks.append("")

    def handle_endtag(self, tag):
        self.on -= tag == "article"
        None if tag == "b" else self.blocks.append("")

    def handle_data(self, data):
        self.blocks[-1] += data if self.on else ""


def test_op8_query_against_a_plain_cut(spark):
    got = {r["page_id"]: r for r in rows_of(queries.op8_main_text(spark, SF))}
    for r in spark.read.parquet(f"{SF}/pages.parquet").collect():
        p = Plain()
        p.feed(r["html"])
        want = "\n".join(x for x in (" ".join(b.split()) for b in p.blocks) if x)
        assert (got[r["page_id"]]["text"], got[r["page_id"]]["n_chars"], got[r["page_id"]]["url"]) == (want, len(want), r["url"])


def test_op8_columns_nulls_and_empty_tables(spark):
    pages = spark.createDataFrame([(1, "u", None, "own"), (2, None, "", "own")], "page_id long, url string, html string, text string")
    assert [(r["text"], r["text_in"]) for r in rows_of(mainbody.extracted(pages))] == [("", "own")] * 2
    assert mainbody.extracted(pages.limit(0)).count() == 0


def test_empty_tables_of_the_others(spark):
    none = spark.createDataFrame([], "doc_id long, text string, html string, payload binary, digest string")
    assert interleave.resolve(interleave.parse_sequences(none.select("doc_id", "html")), interleave.read_store(interleave.media_store(none))).count() == 0
    assert toxicity.with_scores(none.select("doc_id", "text"), toxicity.fit([], [])).count() == 0
    assert chat.examples(spark.createDataFrame([], "conv_id long, turn long, role string, text string")).count() == 0
    kept = toxicity.with_scores(spark.createDataFrame([(1, None, 4)], "doc_id long, text string, score int"), toxicity.fit([], []))
    assert rows_of(kept) == [{"doc_id": 1, "text": None, "score_in": 4, "score": 0.5}]


# Sizes must not change results.


def test_op5_is_the_same_without_broadcasts(spark, monkeypatch):
    want = sorted(map(str, queries.op5_decontaminate(spark, SF).collect()))
    monkeypatch.setattr(common, "BROADCAST_BYTES", 0)
    assert sorted(map(str, queries.op5_decontaminate(spark, SF).collect())) == want


def test_op5_takes_thousands_of_items(spark):
    r = random.Random(4)
    items = [(i, " ".join(f"v{r.randrange(5000)}" for _ in range(40))) for i in range(8000)]
    docs = spark.createDataFrame([(1, "x " + items[17][1]), (2, words(400))], "doc_id long, text string")
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = {x["doc_id"]: x for x in rows_of(decontaminate.marked(docs, bench))}
    assert got[1]["items"] == ["17"] and got[1]["spans"] == [{"start": 1, "end": 41}] and got[2]["spans"] == []


@pytest.mark.parametrize("batches", [1, 9])
def test_op7_is_the_same_in_any_number_of_batches(spark, batches):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    want = sorted(map(str, lines.without_repeats(docs).collect()))
    assert sorted(map(str, lines.without_repeats(docs, batches=batches).collect())) == want


def test_op7_deals_no_run_again(spark):
    store = lines.LineRuns(spark, buckets=3)
    for d in range(3):
        store.add(spark.range(d * 10, d * 10 + 15).select(F.col("id").alias("h1"), (F.col("id") * 7).alias("h2"), F.lit(d).cast("long").alias("doc")))
    batch = store.read(store.write(spark.createDataFrame([(1, 7, 9), (99, 99, 9)], "h1 long, h2 long, doc long")))
    rows = store.unseen(batch)
    assert [r["h1"] for r in rows.collect()] == [99] and [r["h1"] for r in store.known(batch).collect()] == [1]
    a, b = store.runs()
    for df in (rows, store.known(batch), store.merged(a, b)):
        plan = df._jdf.queryExecution().executedPlan().toString()
        assert "Exchange" not in plan and "SortMergeJoin" in plan and "Bucketed: true" in plan
    keys = [r["h1"] for run in store.runs() for r in run.collect()]
    assert len(keys) == len(set(keys)) == 35
    assert {r["h1"] for r in store.repeated(2).collect()} == set(range(10, 15)) | set(range(20, 25))


def test_op7_drops_lines_by_place(spark):
    same = "a line of twenty chars and more"
    docs = spark.createDataFrame([(1, f"{same}\nx\n{same}\n\n{same}"), (1, f"y\n{same}"), (2, same), (3, f"{same}\nz"), (None, same)], "doc_id long, text string")
    assert sorted((str(r["doc_id"]), r["text"]) for r in rows_of(lines.without_repeats(docs))) == [("1", "x\n"), ("1", "y"), ("2", ""), ("3", f"{same}\nz"), ("None", "")]


def test_op3_count_table_and_cutoffs(spark):
    texts = ["a b a b c", "A b c", None, "c"]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    seen = Counter()
    for t in texts:
        w = (t or "").lower().split()
        seen.update(tuple(w[i : i + n]) for n in (1, 2, 3) for i in range(len(w) - n + 1))
    for sizes in ({}, {"bucket_grams": 3, "batch_tokens": 2}):
        got = rows_of(backoff.count_table(docs, **sizes))
        assert sorted(r["n"] for r in got) == sorted(seen.values()) and len({r["gram"] for r in got}) == len(got)
    total = sum(n for g, n in seen.items() if len(g) == 1)
    for cutoff in (1, 2):
        want = {}
        for i, t in enumerate(texts):
            w, s = (t or "").lower().split(), 0.0
            for j in range(len(w)):
                back = 0
                for n in range(min(j, 2), -1, -1):
                    gram = tuple(w[j - n : j + 1])
                    if seen[gram] >= (cutoff if n else 1):
                        s += np.log(seen[gram] / (seen[gram[:-1]] if n else total)) + back * np.log(0.4)
                        break
                    back += 1
            want[i] = s
        got = {r["doc_id"]: r["log_score"] for r in rows_of(backoff.score(docs, cutoff=cutoff))}
        assert all(abs(got[i] - want[i]) < 1e-9 for i in want)


def test_large_ids_stay_exact_beside_nulls(spark):
    big = (1 << 62) + 1
    docs = spark.createDataFrame([(big, "some words here"), (None, "other words there"), (big + 2, "some words here")], "doc_id long, text string")
    assert {r["doc_id"] for r in backoff.score(docs).collect()} == {r["doc_id"] for r in simhash.classes(docs).collect()} == {big, big + 2, None}


# Near duplicates.


def similarity(a, b):
    return len(a & b) / len(a | b) if a | b else 1.0


def shingles_of(text, k=5):
    w = (text or "").lower().split()
    return {" ".join(w[i : i + k]) for i in range(max(1, len(w) - k + 1))} if w else set()


def test_pairs_just_over_the_limit_are_found(spark):
    r = random.Random(17)
    word = lambda: "".join(r.choice("abcdefghijkl") for _ in range(7))
    texts, pairs = {}, 0
    while pairs < 250:
        base = [word() for _ in range(150)]
        near = list(base)
        for _ in range(3):
            near[r.randrange(150)] = word()
        a, b = " ".join(base), " ".join(near)
        if 0.80 <= similarity(shingles_of(a), shingles_of(b)) <= 0.85:
            texts[2 * pairs], texts[2 * pairs + 1], pairs = a, b, pairs + 1
    got = {x["doc_id"] for x in simhash.one_each(spark.createDataFrame(list(texts.items()), "doc_id long, text string")).collect()}
    assert {i for i in texts if i % 2 == 0} <= got and sum(i % 2 for i in got) <= 5


def test_hot_buckets_of_likely_links_lose_nothing(spark, monkeypatch):
    r = random.Random(2)
    base = [r.getrandbits(64) for _ in range(4)]
    rows = []
    for i in range(300):
        p = [w ^ (1 << r.randrange(64)) ^ (1 << r.randrange(64)) for w in base]
        rows.append((i, *(w - (1 << 64) if w >> 63 else w for w in p)))
    groups = spark.createDataFrame(rows, "id long, w0 long, w1 long, w2 long, w3 long")

    def nodes():
        return {x["node"]: x["component"] for x in simhash.components(simhash.likely_links(groups, simhash.SIMILAR)).collect()}

    whole = nodes()
    monkeypatch.setattr(simhash, "HOT", 50)
    assert nodes() == whole and set(whole.values()) == {0} and len(whole) >= 299


def brute_near(texts):
    sets = {i: shingles_of(t) for i, t in texts.items()}
    root = {i: i for i in texts}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    ids = sorted(texts)
    for x in ids:
        for y in ids:
            if x < y and similarity(sets[x], sets[y]) >= 0.8:
                a, b = find(x), find(y)
                root[max(a, b)] = min(a, b)
    return {i for i in ids if find(i) == i}


# The pipeline, stage by stage.


def test_each_stage_against_a_plain_version(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    stages = dict(corpus_pipeline.STAGES)
    assert list(stages) == ["toxicity", "line_dedup", "near_dedup", "decontamination", "mixing"]
    texts = lambda df: {r["doc_id"]: r["text"] for r in df.collect()}
    a = common.staged(stages["toxicity"](spark, docs, SF), "t")
    model = toxicity.train(docs, spark.read.parquet(f"{SF}/labels.parquet"))
    assert texts(a) == {i: t for i, t in texts(docs).items() if plain_score(model, t) < 0.7}
    b = common.staged(stages["line_dedup"](spark, a, SF), "t")
    key = lambda s: re.sub("[A-Z]", lambda m: m[0].lower(), s.strip(" \t\n\x0b\x0c\r"))
    holders = defaultdict(set)
    for i, t in texts(a).items():
        for line in t.split("\n"):
            holders[key(line)].add(i)
    gone = lambda i, line: len(key(line)) >= 20 and len(holders[key(line)]) >= 3 and i < max(holders[key(line)])
    assert texts(b) == {i: "\n".join(x for x in t.split("\n") if not gone(i, x)) for i, t in texts(a).items()}
    c = common.staged(stages["near_dedup"](spark, b, SF), "t")
    assert set(texts(c)) == brute_near(texts(b))
    d = common.staged(stages["decontamination"](spark, c, SF), "t")
    split = lambda t: [w for w in re.split(r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or "")) if w]
    windows = set()
    for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect():
        w = split(r["text"])
        windows |= {tuple(w[i : i + 10]) for i in range(max(1, len(w) - 9))} if w else set()
    holds = lambda t: any(tuple(w[i : i + n]) in windows for w in [split(t)] for n in {len(x) for x in windows} for i in range(len(w) - n + 1))
    assert texts(d) == {i: t for i, t in texts(c).items() if not holds(t)}
    for df in (a, b, c, d):
        assert df.columns == docs.columns
    e = rows_of(stages["mixing"](spark, d, SF))
    kept = texts(d)
    assert all(r["text"] == kept[r["doc_id"]] and r["size"] == len(r["text"].split()) and 1 <= r["copies"] <= 3 for r in e)
    taken, target = Counter(), {}
    for r in e:
        taken[r["source"]] += r["copies"] * r["size"]
        target[r["source"]] = r["target"]
    assert all(abs(taken[s] - target[s]) <= 0.05 * target[s] + 20 for s in target)
    assert sorted((r["doc_id"], r["copies"]) for r in rows_of(corpus_pipeline.run(spark, SF))) == sorted((r["doc_id"], r["copies"]) for r in e)


def plain_score(model, text):
    """The score by Python integers, n-gram by n-gram."""
    flat = " " + " ".join((text or "").lower().split()) + " "
    slots = set()
    for i in range(len(flat)):
        h = 0
        for n in range(1, 7):
            if i + n > len(flat):
                break
            h = ((h ^ ord(flat[i + n - 1])) * 0x01000193 + n) & 0xFFFFFFFF
            if n >= 2:
                z = h ^ (h >> 15)
                slots.add(((z * 0x9E3779B1) & 0xFFFFFFFF) >> (32 - toxicity.BITS))
    z = model.bias + sum(float(model.weights[s]) for s in slots)
    return 1 / (1 + np.exp(-np.clip(z, -60, 60)))


def test_op6_query_scores_as_a_plain_sum(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    model = toxicity.train(docs, spark.read.parquet(f"{SF}/labels.parquet"))
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    got = {r["doc_id"]: r["score"] for r in rows_of(queries.op6_toxicity(spark, SF))}
    assert got.keys() == texts.keys() and all(abs(got[i] - plain_score(model, texts[i])) < 1e-5 for i in sorted(texts)[:120])


def test_op1_query_with_null_and_repeated_texts(spark, tmp_path):
    spark.createDataFrame([(1, None, "x"), (2, "", "y"), (3, "same", "z"), (3, "same", "z"), (None, "ä" * 100, None)], "doc_id long, text string, digest string").write.parquet(f"{tmp_path}/documents.parquet")
    got = rows_of(queries.op1_media_sequences(spark, str(tmp_path)))
    assert sorted((str(r["doc_id"]), r["n_bytes"], r["payload_bytes"]) for r in got) == [("1", 0, 64), ("2", 0, 64), ("3", 4, 64), ("3", 4, 64), ("None", 200, 256)]
    assert len({r["payload_sha256"] for r in got}) == 3


@pytest.mark.parametrize("part", [12_000_000, 2_000])
def test_no_pair_over_the_limit_is_left_out(spark, monkeypatch, part):
    """Short texts too, of which drawn bits of signatures miss many: the rows that stay are those of a brute force."""
    monkeypatch.setattr(simhash, "PART", part)
    r = random.Random(23)
    word = lambda: "".join(r.choice("abcdefghijkl") for _ in range(7))
    texts = {}
    for i in range(400):
        base = [word() for _ in range(r.choice([8, 9, 12, 13, 30, 80]))]
        near = base + [word()] if i % 2 else base[:-1] if i % 4 else base[:2] + [word()] + base[3:]
        texts[2 * i], texts[2 * i + 1] = " ".join(base), " ".join(near)
    texts |= {800: "", 801: " ", 802: None, 803: "one", 804: "ONE", 805: texts[0].upper(), 806: "two words"}
    sets = {i: shingles_of(t) for i, t in texts.items()}
    want = {i for i in texts if not any(similarity(sets[i], sets[j]) >= 0.8 for j in range(i))}
    assert 100 < len(texts) - len(want)
    got = {x["doc_id"] for x in simhash.one_each(spark.createDataFrame(list(texts.items()), "doc_id long, text string")).collect()}
    assert got == want


def test_a_pair_that_signatures_set_apart_is_found(spark):
    """Signatures of alike short texts may differ in more bits than a signature's radius or limit; the pair counts all the same."""
    r = random.Random(31)
    word = lambda: "".join(r.choice("abcdefghijkl") for _ in range(7))
    found = {}
    while len(found) < 10:
        base = [word() for _ in range(8)]
        a, b = " ".join(base), " ".join([*base, word()])
        bits = [int(x ^ y).bit_count() for x, y in zip(simhash.signature(a, simhash.SIMILAR), simhash.signature(b, simhash.SIMILAR), strict=True)]
        if bits[0] > simhash.SIMILAR.radius or sum(bits[:2]) > simhash.SIMILAR.limit:
            assert similarity(shingles_of(a), shingles_of(b)) >= 0.8
            found |= {len(found): a, len(found) + 1: b}
    got = {x["doc_id"] for x in simhash.one_each(spark.createDataFrame(list(found.items()), "doc_id long, text string")).collect()}
    assert got == {i for i in found if i % 2 == 0}


def test_the_near_stage_links_signatures_too(spark, monkeypatch):
    """Signatures are made of every text and linked, copies of a signature by their group; the sets still decide what stays."""
    r = random.Random(41)
    word = lambda: "".join(r.choice("abcdefghijkl") for _ in range(7))
    base = [word() for _ in range(300)]
    texts = {0: " ".join(base), 1: " ".join([*base, word()]), 2: " ".join(word() for _ in range(300)), 3: "", 4: None, 5: " ".join(base[:150])}
    made, dealt = [], []
    real, linked = simhash.fingerprints, simhash.likely_links
    monkeypatch.setattr(simhash, "fingerprints", lambda docs, *a, **k: (made.append(docs.count()), real(docs, *a, **k))[1])
    monkeypatch.setattr(simhash, "likely_links", lambda groups, plan: (dealt.append(groups.count()), linked(groups, plan))[1])
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    got = {x["doc_id"] for x in queries.stage_near(spark, docs, "").collect()}
    assert got == {0, 2, 3, 5}
    assert made == [6] and len(dealt) == 1 and 3 <= dealt[0] <= 5
    # Signatures that are equal, and those that differ in few bits, are links by themselves.
    prints = spark.createDataFrame([(4, 5, 6, 7, 8), (2, 5, 6, 7, 8), (9, 4, 6, 7, 8), (11, -1, -1, 0, 0)], "id long, w0 long, w1 long, w2 long, w3 long")
    found = simhash.components(simhash.signed_links(prints, simhash.SIMILAR))
    assert {x["node"]: x["component"] for x in found.collect() if x["node"] != 2} == {4: 2, 9: 2}

"""Tokenizers against their libraries, WARC round trips, URL rules, and the pipeline against brute force."""

import base64
import gzip
import hashlib
import random

import pytest
from pyspark.sql import functions as F

from treesim.llm import sentence_pieces, token_counts, url_filter, warc

EDGE = [None, "", " ", "a", "  two  spaces ", "日本語 текст\n\n\tz", "emoji 😀😀 x▁y", "aaaaaaa" * 40, "<|endoftext|> it's we'll", "x\u0000y\x85z"]


@pytest.fixture(scope="module")
def texts(spark):
    return EDGE + [r.text for r in spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("text").limit(60).collect()]


@pytest.fixture(scope="module")
def pieces():
    return sentence_pieces.Pieces.load(sentence_pieces.default_model())


def test_pieces_against_the_library(texts, pieces):
    """The same pieces and scores as a unigram model of the library; equal but for ties in the score."""
    import sentencepiece
    from sentencepiece import sentencepiece_model_pb2 as pb

    m = pb.ModelProto()
    with open(sentence_pieces.default_model(), "rb") as f:
        m.ParseFromString(f.read())
    m.trainer_spec.model_type = 1
    for i, p in enumerate(m.pieces):
        p.score = float(pieces.scores[i])
    lib = sentencepiece.SentencePieceProcessor(model_proto=m.SerializeToString())
    cost = lambda ids: sum(float(pieces.scores[i]) for i in ids)
    for t, ids in zip(texts, pieces.encode(texts), strict=True):
        want = lib.encode(t or "") if "\0" not in (t or "") else ids.tolist()
        assert len(ids) == len(want) and abs(cost(ids.tolist()) - cost(want)) < 1e-2 * max(1, len(want))
        assert pieces.decode(ids) == (t or "").replace("▁", " ")


def test_viterbi_is_optimal(pieces):
    rng = random.Random(2)
    index = {p: i for i, p in enumerate(pieces.pieces)}
    for _ in range(60):
        word = "▁" + "".join(rng.choice(["th", "e", "ing", "é", "s", "漢"]) for _ in range(rng.randint(1, 6)))
        best = [0.0] + [-1e18] * len(word)
        for j in range(1, len(word) + 1):
            for i in range(j):
                i_id = index.get(word[i:j])
                gain = float(pieces.scores[i_id]) if i_id is not None else float(pieces.unknown) if j - i == 1 else -1e18
                best[j] = max(best[j], best[i] + gain)
        ids = pieces.encode([word[1:]])[0].tolist()
        known = sum(float(pieces.scores[i]) for i in ids if i not in set(pieces.byte_ids.tolist()))
        unknown = sum(index.get(c) is None for c in word)
        assert abs(known + unknown * float(pieces.unknown) - best[-1]) < 1e-3


def test_decode_bytes(pieces):
    ids = pieces.byte_ids
    assert pieces.decode([int(ids[0xE2]), int(ids[0x82])]) == "\ufffd"
    assert pieces.decode([int(ids[b]) for b in "€".encode()]) == "€"


def test_encode_and_decode_frames(spark):
    d = spark.createDataFrame(list(enumerate(EDGE)), "doc_id long, text string")
    tokens = sentence_pieces.encode(d)
    back = {r.doc_id: r.text for r in sentence_pieces.decode(tokens).collect()}
    assert back == {i: (t or "").replace("▁", " ") for i, t in enumerate(EDGE)}
    assert all(r.same for r in sentence_pieces.round_trip(d).collect())
    assert sentence_pieces.encode(d.limit(0)).count() == 0


def test_prefix_counts_against_the_library(texts):
    from tokenizers import Tokenizer

    lib = Tokenizer.from_file(token_counts.default_vocabulary())
    count = lambda s: len(lib.encode(s, add_special_tokens=False).ids)
    merges = token_counts.Merges.load(token_counts.default_vocabulary())
    for t, counts in zip(texts, merges.count(texts), strict=True):
        assert counts[-1] == count(t or "") and len(counts) == len(t or "") + 1
    rng = random.Random(4)
    parts = ["a", "the", " ", "  ", "\n", "'", "ll", "s", "!", "é", "漢", "12", "<|endoftext|>", "re"]
    hard = ["".join(rng.choice(parts) for _ in range(rng.randint(1, 20))) for _ in range(60)] + [t[:150] for t in texts if t]
    for t, counts in zip(hard, merges.count(hard), strict=True):
        assert counts.tolist() == [count(t[:i]) for i in range(len(t) + 1)]


def test_count_and_truncate_frames(spark):
    d = spark.createDataFrame(list(enumerate(EDGE)) + [(1, "again")], "doc_id long, text string").withColumn("n_tokens", F.lit("clash"))
    rows = token_counts.count_tokens(d, budget=3, with_prefixes=True).collect()
    assert all(r.prefix_counts[r.chars_in_budget] <= 3 and r.prefix_counts[-1] == r.n_tokens for r in rows)
    cut = token_counts.truncate(d, 3).collect()
    assert len(cut) == len(EDGE) + 1 and all(r.n_tokens <= 3 for r in cut)


PAGES = "page_id long, url string, html string, record_type string"


def test_warc_round_trip(spark, tmp_path):
    bodies = ["", None, "same", "same", "é" * 3000, "x" * 200_000, "same", "last\r\n\r\n"]
    pages = spark.createDataFrame([(10 - i, f"http://h/{i} \n?é", b, "clash") for i, b in enumerate(bodies)] + [(None, None, "same", "c")], PAGES).repartition(3)
    manifest = warc.write(pages, f"file://{tmp_path}/w", file_bytes=3000)
    for split in (500, 1 << 20):
        got = {r.page_id: r for r in warc.read(manifest, split).collect()}
        assert len(got) == 9 and all(r.intact for r in got.values())
        first = {}
        for i, b in sorted(((10 - i, b or "") for i, b in enumerate(bodies))):
            first.setdefault(b, i)
        for i, b in enumerate(bodies):
            r, raw = got[10 - i], (b or "").encode()
            assert (r.payload_bytes, r.payload_digest) == (len(raw), base64.b32encode(hashlib.sha1(raw).digest()).decode())
            lead = first[b or ""]
            assert (r.record_type, r.refers_to) == (("response", None) if lead == 10 - i else ("revisit", lead))
        assert got[None].record_type == "revisit"
    for f in (tmp_path / "w").iterdir():  # any gzip reader can read it
        assert gzip.open(f).read().startswith(b"WARC/1.1\r\n")


def test_warc_is_read_by_many_tasks(spark, tmp_path):
    rng = random.Random(9)
    pages = spark.createDataFrame([(i, "u", "".join(chr(rng.randrange(33, 2000)) for _ in range(400)), "") for i in range(120)], PAGES).repartition(3)
    manifest = warc.write(pages, f"file://{tmp_path}/w")
    split = 8_000
    ranges = sum(-(-r.bytes // split) for r in manifest.collect())
    got = warc.read(manifest, split).withColumn("task", F.spark_partition_id())
    assert got.rdd.getNumPartitions() == ranges > 9
    assert sorted(r.page_id for r in got.collect()) == list(range(120))
    assert got.select("task").distinct().count() > ranges // 2


def test_warc_min_bytes_and_empty(spark):
    pages = spark.createDataFrame([(1, "u", "ab", ""), (2, "u", "ab", ""), (3, "u", "abc", ""), (4, "u", "abc", "")], PAGES)
    kinds = {r.page_id: r.record_type for r in warc.read(warc.write(pages, min_bytes=3)).collect()}
    assert kinds == {1: "response", 2: "response", 3: "response", 4: "revisit"}
    assert warc.read(warc.write(pages.limit(0))).count() == 0


def brute_url(url):
    host, path = "", ""
    if url and "://" in url:
        rest = url.split("://", 1)[1]
        cut = min([rest.find(c) for c in "/?#" if c in rest] or [len(rest)])
        host = "".join(c.lower() if "A" <= c <= "Z" else c for c in rest[:cut])
        tail = rest[cut:]
        path = tail[: min([tail.find(c) for c in "?#" if c in tail] or [len(tail)])]
    fit = [(v, h, p) for v, h, p in url_filter.RULES if (host == h or host.endswith("." + h)) and path.startswith(p)]
    best = max(fit, key=lambda r: len(r[1] + r[2]), default=None)
    return host, path, best and best[1] + best[2], best and best[0]


def test_url_rules(spark):
    urls = [None, "", "no scheme", "http://", "HTTP://WWW.Example.ORG/en/12?x#y", "http://example.org/es/", "https://a.org", "https://a.org/", "x://b.com/de/9", "x://b.com?/de/", "http://xcom/de/", "http://É.com/fr/a#b", "http://a.net/en/1?a=b://c", "http://h?q/p"]
    d = spark.createDataFrame([(i, u, "clash", "clash") for i, u in enumerate(urls)] + [(0, None, "c", "c")], "page_id long, url string, host string, length string").withColumns({"tld": F.lit("mine"), "y": F.lit(3), "_url": F.lit("x"), "_row": F.lit("x"), "_p": F.lit(0)})
    judged = url_filter.judge(d)
    assert judged.columns == ["page_id", "url", "length", "tld", "y", "_url", "_row", "_p", "host", "path", "rule", "p_block", "verdict"]
    got = judged.collect()
    assert all((r.length, r.tld, r.y, r["_url"], r["_p"]) in (("clash", "mine", 3, "x", 0), ("c", "mine", 3, "x", 0)) for r in got)
    assert len(got) == len(urls) + 1
    for r in got:
        host, path, rule, verdict = brute_url(urls[r.page_id])
        assert (r.host, r.path, r.rule) == (host, path, rule)
        assert r.verdict == verdict if verdict else r.verdict in ("allow", "block")
    assert url_filter.judge(d.limit(0)).count() == 0


def test_url_model_on_held_out_urls(spark):
    """Rules' verdicts are learned from urls whose id isn't divisible by 3, and told for the others by the model alone."""
    urls = [f"https://{'shop' if i % 2 else 'news'}{i % 7}.site{i % 5}.com/{'de' if i % 4 < 2 else 'fr'}/{i * 37 % 1000}?q={i}" for i in range(600)]
    d = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")
    hidden = d.filter("page_id % 3 = 0").withColumn("url", F.replace("url", F.lit(".com/"), F.lit(".net/")))  # no rule decides these
    got = {r.page_id: r for r in url_filter.judge(d.filter("page_id % 3 <> 0").unionByName(hidden)).collect() if r.page_id % 3 == 0}
    assert all(r.rule is None for r in got.values())
    right = sum((r.p_block >= 0.5) == ("/de/" in urls[i]) for i, r in got.items())
    assert right >= 0.95 * len(got)


def test_url_model_learns():
    rng = random.Random(3)
    rows = [([rng.randrange(8), rng.randrange(8)], 1.0) for _ in range(400)]
    counts = [(x, n, float((x[0] > 3) != (x[1] > 5))) for x, n in rows]
    first, trees = url_filter.boost(counts, 8)
    right = sum((first + sum(url_filter._value(t, x) for t in trees) > 0) == (y > 0) for x, _, y in counts)
    assert right >= 0.95 * len(counts)


def test_pipeline_against_brute_force(spark, monkeypatch):
    import corpus_pipeline
    from tests.llm.test_text_operators import brute_dedup, brute_hits, brute_links

    sf = "/root/testdata/sf0.001"
    bench = [(r.item_id, r.text) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    clean = corpus_pipeline.drop_toxic(spark, docs, sf)
    assert clean.columns == docs.columns
    rows = [(r.doc_id, r.text) for r in clean.collect()]
    kept = brute_dedup(rows)
    rows = [(i, t) for i, t in rows if kept[i][0] == i]
    classes = brute_links(rows)
    rows = [(i, t) for i, t in rows if classes[i][0] == i]
    rows = [(i, t) for i, t in rows if not brute_hits(t, bench)[1]]
    pieces = sentence_pieces.Pieces.load(sentence_pieces.default_model())
    want = {i: ids.tolist() for (i, _), ids in zip(rows, pieces.encode([t for _, t in rows]), strict=True)}
    got = {r.doc_id: r.token_ids for r in corpus_pipeline.run(spark, sf).collect()}
    assert got == want and len(got) > 50

"""The training-data operators on Spark: contracts, edge cases, brute force."""

from __future__ import annotations

import base64
import hashlib
import re
import struct
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
import zstandard
from pyspark.sql import functions as F
from pyspark.sql import types as T

from subspace.llm import bpe_rounds, components, hyper_lang, jaccard_join, line_windows, ogg_media, online_packing, pivot_index, queries, role_repair, url_cascade, warc_zstd

DOC = "doc_id long, text string, lang string, source string, n_chars long"
LONG = "Lorem ipsum dolor sit amet, consectetur adipiscing elit. " * 4000


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(1, "one two three\nfour\nfive six", "en", "a", 9), (1, "one two three\nfour\nfive six", "en", "a", 9), (2, None, None, None, None), (3, "", "en", "a", 0), (4, LONG, "en", "a", 1), (None, "one two three\nfour\nfive six", "de", None, 3), (5, "12 34 !!", "de", "b", 8), (6, "日本語 テキスト", "ja", "b", 5)]
    return spark.createDataFrame(rows, DOC).repartition(3)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], DOC)


def text_rows(docs):
    return [(r["doc_id"], r["text"] or "") for r in docs.collect()]


def test_media(docs, empty):
    got = ogg_media.describe_media(ogg_media.encode_texts(docs.withColumn("media", F.lit(1)))).collect()
    want = Counter()
    for key, text in text_rows(docs):
        data = text.encode()
        payload = data + bytes(-len(data) % 64 if data else 64)
        want[key, len(data), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-64:])] += 1
    assert Counter(tuple(r)[:5] for r in got) == want
    assert len({(r["payload_sha256"], r["media_sha256"], r["media_bytes"], r["feature"]) for r in got}) == len({r["payload_sha256"] for r in got})
    assert ogg_media.describe_media(ogg_media.encode_texts(empty)).count() == 0
    packets = ogg_media.packets_of(ogg_media.encode_texts(docs))
    assert packets.groupBy("doc_id", "serial").count().count() >= 2 and packets.where("time_us is not null").count() > 0


def test_language(spark, docs, empty):
    got = {r["doc_id"]: r for r in hyper_lang.identify(docs).collect()}
    assert got[2]["lang_pred"] == got[3]["lang_pred"] == got[5]["lang_pred"] == "und" and got[5]["score"] == 0
    for key, r in got.items():
        assert r["held_out"] == (key is not None and zlib.crc32(str(key).encode()) % 3 == 1) and 0 <= r["score"] <= 1
    assert hyper_lang.identify(empty).count() == 0
    assert {r["lang_pred"] for r in hyper_lang.identify(docs.withColumn("lang", F.lit(None).cast("string"))).collect()} == {"und"}


def test_language_held_out_accuracy(spark, sf):
    d = spark.read.parquet(f"{sf.rsplit('/', 1)[0]}/sf0.01/documents.parquet")
    got = hyper_lang.identify(d).join(d, "doc_id").where("held_out").agg(F.avg((F.col("lang") == F.col("lang_pred")).cast("int"))).first()[0]
    assert got > 0.97


@pytest.mark.parametrize("rate", [0.01, 0.9])
def test_url_rules(spark, rate):
    urls = ["http://A.Example.NET/en/x", "https://example.net/en", "http://net/", "http://net", "x://shop.example.com:80/de/1?q=/en/", "ftp://w.org/fr/#a", "http://notexample.com/de/", "no url", None, "", "a://b://c/d", "http://x.y.net/\npath?z", "http://İ.net/", "http://.net/"]
    pages = spark.createDataFrame([(i, u) for i, u in enumerate(urls)], "page_id long, url string").withColumn("host", F.lit("clash"))
    got = {r["page_id"]: (r["host"], r["path"], r["rule"], r["verdict"]) for r in url_cascade.apply_rules(pages, url_cascade.RULES, rate=rate).collect()}

    def judge(url):
        if not url or "://" not in url:
            return "", "", None, "allow"
        rest = url.split("://", 1)[1]
        host = re.match(r"[^/?#]*", rest)[0]
        path = re.match(r"[^?#]*", rest[len(host) :])[0]
        host = "".join(c.lower() if "A" <= c <= "Z" else c for c in host)
        fits = [r for r in url_cascade.RULES if (host == r.host or host.endswith("." + r.host)) and path.startswith(r.path)]
        best = max(fits, key=lambda r: len(r.key), default=None)
        return host, path, best and best.key, best.verdict if best else "allow"

    assert got == {i: judge(u) for i, u in enumerate(urls)}
    assert url_cascade.apply_rules(pages.limit(0), url_cascade.RULES).count() == 0


def test_url_cascade_is_exact_over_its_universe(spark):
    universe = spark.range(4000).select(F.concat(F.lit("key"), "id").alias("key"))
    listed = universe.where("key like '%7'").unionByName(spark.createDataFrame([("elsewhere",)], "key string"))
    cascade = url_cascade.build_cascade(universe, listed, rate=0.3)
    assert len(cascade.levels) > 2
    wrong = universe.where(cascade.contains(F.col("key")) != F.col("key").like("%7")).count()
    assert wrong == 0
    assert url_cascade.build_cascade(universe, listed.where("key = 'elsewhere'")).levels == ()
    assert url_cascade.semi_join_filter(universe, listed).count() == 400
    with pytest.raises(url_cascade.TooLarge):
        url_cascade._level(universe, 1 << 30, 0.001, 0)


def test_url_rules_of_a_table_and_of_a_list_too_long_for_filters(spark, monkeypatch):
    urls = [f"http://{a}.site{i}.{b}/{c}/x" for i in range(12) for a in ("www", "a.b") for b in ("com", "net") for c in ("en", "de", "")] + [None, "no url", "http://net/"]
    pages = spark.createDataFrame([(i, u) for i, u in enumerate(urls)] + [(0, urls[0])], "page_id long, url string")
    rows = [("block" if i % 3 else "allow", f"site{i}.{b}", p) for i in range(0, 400, 2) for b in ("com", "net") for p in ("/", "/en/")] + [("block", "net", "/de/"), ("allow", "net", "/de/"), (None, "com", "/"), ("block", None, "/"), ("block", "com", None)]
    table = spark.createDataFrame(rows, "verdict string, host string, path string")
    rules = [url_cascade.Rule(*r) for r in rows if None not in r]

    def judge(url):
        if not url or "://" not in url:
            return None, "allow"
        host, _, path = url.split("://")[1].partition("/")
        fits = [r for r in rules if (host == r.host or host.endswith("." + r.host)) and ("/" + path).startswith(r.path)]
        best = max(fits, key=lambda r: (len(r.key), len(r.host), r.key), default=None)
        return (best.key, "block" if any(r.verdict == "block" for r in fits if r.key == best.key) else "allow") if best else (None, "allow")

    want = Counter((i, *judge(u)) for i, u in [*enumerate(urls), (0, urls[0])])
    read = lambda r: Counter((x["page_id"], x["rule"], x["verdict"]) for x in url_cascade.apply_rules(pages, r).collect())
    assert read(table) == want and read(rules) == want
    monkeypatch.setattr(url_cascade, "MAX_BITS", 64)
    assert read(table) == want
    assert url_cascade.apply_rules(pages, table.limit(0)).where("rule is not null").count() == 0


def dedup_by_hand(rows):
    """``rows``: (order, text); removes later windows."""
    first, lines_of = {}, {}
    for order, text in sorted(set(rows)):
        lines = text.split("\n")
        solid = [i for i, x in enumerate(lines) if x.strip(" ")]
        lines_of[order, text] = (lines, solid)
        for at in zip(solid, solid[1:], solid[2:], strict=False):
            first.setdefault(tuple(lines[i].strip(" ") for i in at), (order, text, at[0]))
    out = {}
    for (order, text), (lines, solid) in lines_of.items():
        gone = {i for at in zip(solid, solid[1:], solid[2:], strict=False) if first[tuple(lines[j].strip(" ") for j in at)] != (order, text, at[0]) for i in at}
        out[order, text] = "\n".join(x for i, x in enumerate(lines) if i not in gone)
    return out


def test_lines(spark):
    rows = [(1, "a\nb\nc\nd"), (2, "x\na\nb \n\nc\nd\ny"), (3, "a\nb"), (4, ""), (5, "q\nq\nq\nq\nq"), (6, "a\nb\nc\nz\nb\nc\nd"), (7, "\n\n\n\n")]
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumn("extra", F.lit("kept"))
    got = {(r["doc_id"], r["extra"]): r["text"] for r in line_windows.dedup_lines(df).collect()}
    assert got == {(k, "kept"): v for (k, _), v in dedup_by_hand(rows).items()}
    odd = spark.createDataFrame([(1, None), (None, "a\nb\nc"), (2, "a\nb\nc"), (2, "a\nb\nc")], "doc_id long, text string")
    assert Counter((r["doc_id"], r["text"]) for r in line_windows.dedup_lines(odd).collect()) == Counter({(1, None): 1, (None, ""): 1, (2, "a\nb\nc"): 2})
    assert line_windows.dedup_lines(odd.limit(0)).count() == 0
    clash = ["_covered", "_lines", "_row", "_row1", "solid", "h1", "_ORDER"]
    named = df.select("*", *[F.lit(i).alias(c) for i, c in enumerate(clash)], F.lit("own").alias("LINES_IN"))
    cleaned = line_windows.dedup_lines(named)
    assert cleaned.columns == ["doc_id", "text", "extra", *clash, "lines_in", "lines_removed"]
    assert {(r["doc_id"], r["extra"]): r["text"] for r in cleaned.collect()} == got
    assert {tuple(r[c] for c in clash) for r in cleaned.collect()} == {tuple(range(len(clash)))}


def join_splits(df):
    """Whether adaptive execution has split a join of the plan that was run."""
    df.write.format("noop").mode("overwrite").save()
    df.collect()
    return "skew=true" in df._jdf.queryExecution().executedPlan().toString()


@pytest.fixture
def eager_splits(spark):
    """Settings under which a hot key of a small table is split as one of a large table would be."""
    keys = {"spark.sql.autoBroadcastJoinThreshold": "-1", "spark.sql.adaptive.autoBroadcastJoinThreshold": "-1", "spark.sql.adaptive.skewJoin.skewedPartitionThresholdInBytes": "10k", "spark.sql.adaptive.skewJoin.skewedPartitionFactor": "1.5",
            "spark.sql.adaptive.advisoryPartitionSizeInBytes": "10k", "spark.sql.adaptive.coalescePartitions.enabled": "false", "spark.sql.shuffle.partitions": "9"}
    before = {k: spark.conf.get(k, None) for k in keys}
    for k, v in keys.items():
        spark.conf.set(k, v)
    yield
    for k, v in before.items():
        spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def test_hot_keys_of_joins_are_split(spark, eager_splits):
    passage = "\n".join(f"line {i} of a passage that many documents share" for i in range(3))
    docs = spark.range(9000).repartition(8).select(F.col("id").alias("doc_id"), F.concat(F.lit(passage), F.lit("\nown "), "id", F.lit("\nand "), F.col("id") * 7, F.lit("\nend "), F.col("id") * 3).alias("text"))
    assert join_splits(line_windows.covered_lines(docs))
    same = spark.range(9000).repartition(8).select(F.lit(None).cast("long").alias("doc_id"), F.concat(F.lit(passage + "\n" + passage), F.when(F.col("id") % 3 == 0, F.col("id").cast("string")).otherwise("")).alias("text"))
    assert join_splits(line_windows.dedup_lines(same))
    pages = spark.range(9000).repartition(8).select(F.col("id").alias("page_id"), F.lit("u").alias("url"), F.when(F.col("id") % 3 > 0, F.lit("an error page " * 20)).otherwise(F.concat(F.lit("page"), "id")).alias("html"))
    assert join_splits(warc_zstd.with_revisits(pages))


def similar_by_hand(rows):
    sets = {}
    for key, text in rows:
        words = re.findall(r"\w+", (text or "").lower())
        sets[key] = frozenset(zip(*(words[i:] for i in range(5)), strict=False)) if len(words) >= 5 else frozenset([tuple(words)] if words else [])
    links, root = Counter(), {k: k for k in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    keys = sorted(sets)
    for i, a in enumerate(keys):
        for b in keys[i + 1 :]:
            if sets[a] and sets[b] and len(sets[a] & sets[b]) / len(sets[a] | sets[b]) >= 0.8:
                links[a] += 1
                links[b] += 1
                x, y = sorted((find(a), find(b)))
                root[y] = x
    return {k: (find(k), links[k]) for k in keys}


def test_near_duplicates(spark, monkeypatch):
    base = [f"w{i}" for i in range(60)]
    rows = [(i, " ".join(base[:i] + [f"new{i}"] + base[i + 1 :])) for i in range(40)] + [(100 + i, " ".join(base)) for i in range(3)]
    rows += [(200, "short text"), (201, "Short, text!"), (202, ""), (203, None), (204, "!!!"), (205, "...")]
    rows += [(300 + i, " ".join(f"z{i}{j}" for j in range(30))) for i in range(5)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3).withColumn("key", F.lit(1))
    want = similar_by_hand(rows)
    read = lambda: {r["doc_id"]: (r["class_id"], r["links"]) for r in jaccard_join.near_duplicates(df).collect()}
    assert read() == want
    monkeypatch.setattr(jaccard_join, "BLOCK_MEMBERS", 8)  # homes are cut into blocks
    assert read() == want
    monkeypatch.setattr(jaccard_join, "BLOCK_BYTES", 700)
    assert read() == want
    assert jaccard_join.near_duplicates(df.limit(0)).count() == 0
    odd = spark.createDataFrame([(1, "a b c d e f"), (1, "a b c d e f"), (None, "a b c d e f"), (2, "k l m n o p")], "doc_id long, text string")
    assert Counter((r["doc_id"], r["class_id"], r["links"]) for r in jaccard_join.near_duplicates(odd).collect()) == Counter({(1, 1, 2): 2, (None, 1, 2): 1, (2, 2, 0): 1})


def test_chained_texts_are_compared_in_linear_work(spark):
    def work(count):
        # every text shares two thirds of its words with the next, so that buckets chain all of them together
        rows = [(i, " ".join(f"w{j}" for j in range(20 * i, 20 * i + 60))) for i in range(count)]
        keyed = jaccard_join.text_classes(spark.createDataFrame(rows, "doc_id long, text string").repartition(3))
        classes = keyed.groupBy("key").agg(F.min("doc_id").alias("first_id"), F.count("*").alias("copies"), F.max(F.length("text")).alias("bytes"))
        members = jaccard_join.bucket_members(keyed, n=5, bands=24, rows=5)
        edges = members.groupBy("band").agg(F.max("key").alias("high"), F.min("key").alias("low"))
        largest = components.components(edges).groupBy("root").count().agg(F.max("count")).first()[0]
        met = jaccard_join.meetings(members, jaccard_join.blocks_of(members, classes))
        side = lambda end: F.sum((F.col("block") == F.col(end)).cast("long"))
        pairs = met.groupBy("low_block", "high_block").agg((side("low_block") * side("high_block")).alias("n")).agg(F.sum("n")).first()[0]
        return pairs / count, largest

    (few, small), (many, large) = work(400), work(3200)
    assert many < 1.3 * few + 1 and many < 40 and large >= small > 3


def test_near_duplicates_of_documents_equal_brute_force(spark, sf):
    d = spark.read.parquet(f"{sf}/documents.parquet")
    got = {r["doc_id"]: (r["class_id"], r["links"]) for r in jaccard_join.near_duplicates(d).collect()}
    assert got == similar_by_hand([(r["doc_id"], r["text"]) for r in d.collect()])


def test_components(spark):
    chain = [(i + 1, i) for i in range(40)] + [(100 + i, 100) for i in range(1, 50)] + [(205, 201), (205, 203), (7, 7)]
    got = {r["node"]: r["root"] for r in components.components(spark.createDataFrame(chain, "high long, low long")).collect()}
    assert got == {**{i: 0 for i in range(1, 41)}, **{100 + i: 100 for i in range(1, 50)}, 203: 201, 205: 201}
    assert components.components(spark.createDataFrame([], "high long, low long")).count() == 0


def test_neighbours(spark):
    rng = np.random.default_rng(3)
    points = rng.normal(size=(600, 16))
    points[50:80] = points[50]
    rows = [(i, [float(x) for x in p]) for i, p in enumerate(points)] + [(1000, None), (1020, [0.0] * 16), (1040, [float("nan")] + [1.0] * 15), (1060, [1.0]), (1080, [float("inf")] * 16), (None, [1.0] * 16)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").repartition(3)
    got = defaultdict(list)
    for r in pivot_index.nearest_neighbours(df, query_step=20).orderBy("query_id", "rank").collect():
        got[r["query_id"]].append((r["rank"], r["vec_id"], r["score"]))
    assert sorted(got) == list(range(0, 600, 20))
    hits = 0
    for q, found in got.items():
        scores = points @ points[q]
        assert [x[0] for x in found] == list(range(1, 21)) and all(abs(scores[i] - s) < 1e-12 for _, i, s in found)
        assert [(-s, i) for _, i, s in found] == sorted((-s, i) for _, i, s in found) and q not in [i for _, i, _ in found]
        scores[q] = -np.inf
        hits += len({i for _, i, _ in found} & set(np.argsort(-scores, kind="stable")[:20].tolist()))
    assert hits / (20 * len(got)) >= 0.9
    few = pivot_index.nearest_neighbours(df.where("vec_id < 5"), query_step=2)
    assert few.count() == 3 * 4
    assert pivot_index.nearest_neighbours(df.limit(0), query_step=20).count() == 0


def test_bpe(spark, docs, empty):
    from tokenizers import Tokenizer

    library, path = Tokenizer.from_file(bpe_rounds.default_path()), bpe_rounds.default_path()
    got = Counter(tuple(r) for r in bpe_rounds.round_trip(docs.withColumn("ids", F.lit(1)), path).collect())
    want = Counter()
    for key, text in text_rows(docs):
        ids = library.encode(text, add_special_tokens=False).ids
        want[key, len(ids), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(library.decode(ids, skip_special_tokens=False).encode()).hexdigest()] += 1
    assert got == want and bpe_rounds.round_trip(empty, path).count() == 0
    again = bpe_rounds.decode_ids(bpe_rounds.encode_texts(docs, path), path)
    assert Counter(map(tuple, again.collect())) == Counter(text_rows(docs))


def test_archives(spark):
    html = ["<p>one</p>", "<p>one</p>", None, "", "<p>two</p>", "<p>one</p>", "x" * 300_000]
    pages = spark.createDataFrame([(i if i != 5 else None, f"http://h/{i}\r\nX: y" if i else None, h) for i, h in enumerate(html)], "page_id long, url string, html string").withColumn("digest", F.lit(1))
    got = {r["page_id"]: tuple(r)[1:] for r in warc_zstd.read_archives(warc_zstd.write_archives(warc_zstd.with_revisits(pages))).collect()}
    digest = lambda x: base64.b32encode(hashlib.sha1((x or "").encode()).digest()).decode()
    want = {0: ("revisit", 1), 1: ("response", None), None: ("revisit", 1), 2: ("revisit", 3), 3: ("response", None), 4: ("response", None), 6: ("response", None)}
    for key, (kind, target) in want.items():
        text = html[5 if key is None else key]
        assert got[key] == (len((text or "").encode()), digest(text), kind, target, None)
    assert warc_zstd.read_archives(warc_zstd.write_archives(warc_zstd.with_revisits(pages.limit(0)))).count() == 0


def test_damaged_dictionaries(spark):
    writer = warc_zstd.ArchiveWriter([b"<p>a page among many %d</p>" % i * 20 for i in range(64)])
    for i in range(3):
        writer.add(warc_zstd.build_record(i, "u", b"<p>a page %d</p>" % i, None))
    archive = writer.take()
    size = struct.unpack_from("<I", archive, 4)[0]
    plain, frames = archive[8 : 8 + size], archive[8 + size :]
    put = lambda raw: struct.pack("<II", warc_zstd.SKIPPABLE, len(raw)) + raw + frames
    whole = zstandard.ZstdCompressor().compress(plain)
    stream = zstandard.ZstdCompressor().compressobj()
    streamed = stream.compress(plain) + stream.flush()  # no size in its header
    archives = {"plain": archive, "whole": put(whole), "streamed": put(streamed), "cut": put(streamed[:-5]), "spoiled": put(whole[:20] + bytes(20) + whole[40:]), "short": put(plain[:30]), "lost": archive[:50]}
    df = spark.createDataFrame([(k, bytearray(v)) for k, v in archives.items()], "name string, content binary")
    for name in archives:
        rows = warc_zstd.read_archives(df.where(F.col("name") == name)).collect()
        good = [r["page_id"] for r in rows if r["error"] is None]
        assert good == ([0, 1, 2] if name in ("plain", "whole", "streamed") else [])
        assert name in ("plain", "whole", "streamed") or "dictionary" in rows[0]["error"]


def test_roles(spark):
    rows = [(c, t, r, x) for c, turns in {1: ["user", "user", "assistant"], 2: ["assistant"], 3: ["system", None], 4: ["USER ", "bot", "user"]}.items() for t, (r, x) in enumerate((r, f"t{c}") for r in turns)]
    rows += [(None, None, "user", None), (9, 0, "user", "same"), (9, 0, "user", "same")]
    rows += [(77, t, "user" if t % 3 else "assistant", "hot") for t in range(300)]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumn("cost", F.lit(1))

    def text_of(parts):
        spark.conf.set("spark.sql.shuffle.partitions", parts)
        got = role_repair.repair_conversations(df).collect()
        assert len(got) == len(rows)
        out, cost = defaultdict(str), Counter()
        for r in sorted(got, key=lambda r: (r["conv_id"] or 0, r["turn"] or 0, r["role"] or "")):
            out[r["conv_id"]] += r["fragment"]
            cost[r["conv_id"]] += r["cost"]
        return dict(out), dict(cost)

    before = spark.conf.get("spark.sql.shuffle.partitions")
    try:
        assert text_of(1) == text_of(13)
        out, cost = text_of(5)
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", before)
    assert out[1] == "<|im_start|>user\nt1\nt1<|im_end|>\n<|im_start|>assistant\nt1<|im_end|>\n" and cost[1] == role_repair.MERGE
    assert out[2].startswith("<|im_start|>user\n<|im_end|>\n<|im_start|>assistant\nt2") and cost[2] == role_repair.INSERT
    assert cost[9] == role_repair.MERGE + role_repair.INSERT
    assert role_repair.repair_conversations(df.limit(0)).count() == 0


def check_pieces(pieces, expected):
    by_doc, by_sequence = defaultdict(list), defaultdict(list)
    for r in pieces:
        by_doc[r["doc_id"]].append((r["start"], r["length"], r["ids_crc32"], r["doc_tokens"]))
        by_sequence[r["sequence_id"]].append((r["offset"], r["length"]))
    for parts in by_sequence.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= 1024 and (at == 1024 or at & (at - 1) == 0)
    for key, ids in expected.items():
        at = 0
        for start, length, crc, total in sorted(by_doc[key]):
            assert start == at and total == len(ids) and crc == zlib.crc32(np.array(ids[start : start + length], "<u4").tobytes())
            at += length
        assert at == len(ids)


def test_packing(spark, docs, empty, monkeypatch):
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(bpe_rounds.default_path())
    rows = [(i, "word " * (i * 37 % 900) + str(i)) for i in range(120)] + [(1000, None), (1001, LONG)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(6)
    expected = {k: [*library.encode(t or "", add_special_tokens=False).ids, 0] for k, t in rows}
    check_pieces(online_packing.pack_documents(df, bpe_rounds.default_path()).collect(), expected)
    monkeypatch.setattr(online_packing, "MERGED", 2)
    pieces = online_packing.pack_documents(df, bpe_rounds.default_path())
    check_pieces(pieces.collect(), expected)
    assert online_packing.padding(pieces).first()["padding"] == 0
    assert online_packing.pack_documents(empty, bpe_rounds.default_path()).count() == 0
    assert online_packing.pack_documents(docs, bpe_rounds.default_path()).count() >= docs.count()


def test_pipeline_stages(spark, sf):
    import corpus_pipeline as p

    assert p.STAGES[0][0] == "language_id" and len(p.STAGES) == 4
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    junk = spark.createDataFrame([(10_001, "12 34", "en", "s", 5), (10_002, None, "en", "s", None), (10_003, None, None, None, None)], DOC)
    docs = docs.unionByName(junk).checkpoint()
    one = p.language_id(spark, docs, sf).checkpoint()
    assert one.columns == p.COLUMNS and one.count() == docs.count() - 3
    two = p.line_dedup(spark, one, sf).checkpoint()
    want = dedup_by_hand([(r["doc_id"], r["text"]) for r in one.collect()])
    kept = {k: v for (k, old), v in want.items() if v.strip() or v == old}
    assert {r["doc_id"]: r["text"] for r in two.collect()} == kept
    three = p.near_duplicates(spark, two, sf).checkpoint()
    classes = similar_by_hand([(r["doc_id"], r["text"]) for r in two.collect()])
    assert sorted(r["doc_id"] for r in three.collect()) == sorted({c for c, _ in classes.values()})
    four = p.packing(spark, three, sf)
    assert set(four.columns) >= {"doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"}
    assert four.select("doc_id").distinct().count() == three.count()
    nothing = docs.limit(0)
    for _, stage in p.STAGES:
        nothing_left = stage(spark, nothing, sf)
        assert nothing_left.count() == 0


def test_registry():
    names = list(queries.QUERIES)
    assert [n.split("_")[0] for n in names] == [f"op{i}" for i in range(1, 11)]
    assert set(queries.ORACLES) <= set(names)
    assert isinstance(T.LongType(), T.DataType)


def test_pipeline_keeps_one_of_repeated_rows(spark, sf):
    import corpus_pipeline as p

    text = "alpha beta gamma delta epsilon zeta eta theta"
    rows = [(1, text, "en", "a", 1), (1, text, "en", "b", 1), (2, text, "en", "a", 1), (3, "", "en", "a", 0), (3, "", "en", "a", 0), (None, "some other words that stand alone here", None, None, None), (5, text.replace("theta", "iota kappa lambda"), "en", "a", 1)]
    got = p.near_duplicates(spark, spark.createDataFrame(rows, DOC), sf).collect()
    assert Counter((r["doc_id"], r["text"]) for r in got) == Counter({(1, text): 1, (3, ""): 2, (None, rows[5][1]): 1, (5, rows[6][1]): 1})

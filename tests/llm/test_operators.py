"""Each operator against a brute-force version, on a small table of awkward rows and on the smallest given table."""

import hashlib
import re
import time
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest

pytest.importorskip("trigrid.llm")
from pyspark.sql import functions as F

from trigrid.llm import byte_bpe, id_coder, line_dedup, mpeg, near_dup, neighbours, packing, pii, quality, queries, recurrent_lm, token_files

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, line string, key string"
LINE = "This line is repeated in many documents, and long enough."
BASE = " ".join(f"word{k}" for k in range(100))
ROWS = [
    (1, None),
    (2, ""),
    (3, " \n\t\n"),
    (4, f"{LINE}\nown line four\n  {LINE.upper()}\t"),
    (5, f"{LINE}\nx"),
    (6, f"  {LINE}  "),
    (7, f"y\n{LINE}\n{LINE}"),
    (8, f"{LINE}\r\nz"),
    (9, f"z\n\n{LINE}"),
    (10, BASE),
    (11, BASE),
    (12, BASE.replace("word50 ", "WORD50\n")),
    (13, BASE + " more"),
    (14, " ".join(f"word{k}" for k in range(40))),
    (15, "one two three"),
    (16, "One two\u000bTHREE"),
    (17, "a.b+c@mail.example.com, 10.0.0.255 and 10.0.0.256 or +49 (30) 123-4567. 4111 1111 1111 1111 http://x.org/a?b."),
    (18, "x@y x@y.z@a.b-c.d @ @@ 1.2.3.4.5.6.7.8 4111111111111112 token = \"abcdef0123456789\" IBAN DE89 3704 0044 0532 0130 00"),
    (19, "Don't naïve Ελλάς ΟΔΟΣ 日本語 'll <|endoftext|> 12345     end  "),
    (20, "\x00\x7f ퟿😀😀 İı ǅ ﬁ é"),
    (21, "long " * 30000),
    (21, "long " * 30000),
    (None, f"{LINE}\n{BASE}"),
]


def table(spark, rows=ROWS):
    return spark.createDataFrame([(i, t, "en", "src0", None, "clash", None) for i, t in rows], SCHEMA)


@pytest.fixture(scope="module")
def odd(spark):
    return table(spark).repartition(3).cache()


@pytest.fixture(scope="module")
def empty(spark):
    return table(spark, [])


@pytest.fixture(scope="module")
def given(spark, sf_dir):
    return spark.read.parquet(f"{sf_dir}/documents.parquet").cache()


def rows_of(df):
    return [(r["doc_id"], r["text"] or "") for r in df.select("doc_id", "text").collect()]


# -- 1 line dedup


def brute_lines(rows):
    key = lambda line: "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in line.strip(" \t\n\x0b\x0c\r"))
    held = defaultdict(set)
    for i, t in rows:
        for line in t.split("\n"):
            if i is not None and len(key(line)) >= 40:
                held[key(line)].add(i)
    out = []
    for i, t in rows:
        lines = t.split("\n")
        kept = [x for x in lines if i is None or len(held[key(x)]) < 5 or i == max(held[key(x)])]
        out.append((i, len(lines), len(lines) - len(kept), hashlib.sha256("\n".join(kept).encode()).hexdigest()))
    return out


def test_line_dedup(odd, given, empty):
    for df in (odd, given):
        found = [tuple(r) for r in line_dedup.line_digest(df).collect()]
        assert Counter(found) == Counter(brute_lines(rows_of(df)))
    assert line_dedup.line_dedup(empty).count() == 0
    whole = line_dedup.line_dedup(odd)
    assert whole.columns == [*odd.columns, "n_lines", "n_dropped"]
    assert whole.where("doc_id = 1").first()["text"] is None


def test_line_dedup_keeps_columns_of_any_name(spark):
    line = "a line that is long enough to be looked at, that is forty characters"
    rows = [(k, f"own {k}\n{line}", 1, "g", 2, 3.0, 4) for k in range(8)]
    df = spark.createDataFrame(rows, "doc_id long, text string, _id int, _gone string, __h int, `a.b` double, N_Lines int")
    out = line_dedup.line_dedup(df)
    assert out.columns == ["doc_id", "text", "_id", "_gone", "__h", "a.b", "n_lines", "n_dropped"]
    assert {tuple(r) for r in out.collect()} == {(k, f"own {k}\n{line}" if k == 7 else f"own {k}", 1, "g", 2, 3.0, 2, int(k < 7)) for k in range(8)}


def test_line_dedup_is_native(odd):
    plan = line_dedup.line_digest(odd)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan


# -- 2 byte-level BPE


def library_bpe():
    from trigrid import _tokenizer_assets
    import tiktoken

    ranks = byte_bpe.ranks("byte_bpe_multi_50k.tiktoken")
    return tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})


def test_byte_bpe(odd, given, empty):
    enc = library_bpe()
    for df in (odd, given):
        found = Counter(tuple(r) for r in byte_bpe.token_digest(df).collect())
        want = Counter()
        for i, t in rows_of(df):
            ids = enc.encode_ordinary(t)
            want[(i, len(ids), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(t.encode()).hexdigest())] += 1
        assert found == want
    assert byte_bpe.token_digest(empty).count() == 0
    r = byte_bpe.tokens(odd.where("doc_id = 19")).first()
    assert r["ids"] == enc.encode_ordinary(ROWS[18][1]) and bytes(r["decoded"]).decode() == ROWS[18][1]


def test_byte_bpe_numbers_words_over_chunks(spark):
    """Words are numbered over a task's chunks and anew past the limit, after none or some encoded beforehand; odd pieces: all bytes, long runs, high planes."""
    rng = np.random.default_rng(5)
    odd = ["a" * 700, "ab" * 200, "\0\n\0", "\U0010fffe\U0010ffff\ud7ff\ue000", "".join(map(chr, range(1, 600))), "🙂" * 90, " \n\n  x", ""]
    rows = [(i, "".join(rng.choice(list("abcé 中'\n1."), rng.integers(0, 80)))) for i in range(150)] + list(enumerate(odd, 150))
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(2)
    enc = library_bpe()
    want = {(i, hashlib.sha256(",".join(map(str, enc.encode_ordinary(t))).encode()).hexdigest(), hashlib.sha256(t.encode()).hexdigest()) for i, t in rows}
    for chunk, limit, seed_docs, seed_words in ((100, 1 << 30, 50, 1000), (100, 150, 1, 0), (1, 0, 1000, 300), (1 << 20, 1000, 100, 40)):
        found = byte_bpe.token_digest(df, chunk=chunk, limit=limit, seed_docs=seed_docs, seed_words=seed_words).collect()
        assert {(r["doc_id"], r["ids_sha256"], r["decoded_sha256"]) for r in found} == want and len(found) == len(rows)


# -- 3 token files


def library_ids(name, texts):
    from trigrid.llm.tokens import _library

    return [e.ids for e in _library(name).encode_batch(texts, add_special_tokens=False)]


def test_token_files(odd, given, empty):
    for df in (odd, given):
        rows = sorted(rows_of(df), key=lambda r: (r[0] is not None, r[0] or 0, r[1]))
        want, at = Counter(), 0
        for (i, _), ids in zip(rows, library_ids("byte_bpe_50k.json", [t for _, t in rows]), strict=True):
            data = np.array([*ids, 0], dtype="<u4").tobytes()
            want[(i, at, len(data) // 4, zlib.crc32(data))] += 1
            at += len(data) // 4
        assert Counter(tuple(r) for r in token_files.file_digest(df).collect()) == want
    assert token_files.file_digest(empty).count() == 0


def test_segment_damage_is_found():
    ids = [np.arange(k, k + 3000, dtype="<u4").tobytes() for k in (0, 5, 70000)]
    data = token_files.write_segment([5, None, 7], ids)
    assert token_files.read_segment(data) == ([5, None, 7], ids)
    for at in (30, len(data) // 2):
        broken = bytearray(data)
        broken[at] ^= 4
        with pytest.raises(ValueError):
            token_files.read_segment(bytes(broken))


def test_segments_are_coded_on_the_jvm(spark, odd):
    files = token_files.write_files(odd)
    plan = token_files.read_files(files)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan and plan.count("trigrid_read_segment") == 1
    by_file = {(r.part, r.segment): token_files.read_segment(bytes(r.content)) for r in files.collect()}
    got = defaultdict(list)
    for r in token_files.read_files(files).orderBy("part", "segment", "place").collect():
        assert r.first == sum(len(x) // 4 for _, x in got[r.part, r.segment])
        got[r.part, r.segment].append((r.doc_id, bytes(r.ids)))
        assert (r.n_tokens, r.ids_crc32) == (len(r.ids) // 4, zlib.crc32(r.ids))
    assert {k: ([d for d, _ in v], [x for _, x in v]) for k, v in got.items()} == by_file


def test_both_coders_give_the_same_bytes(spark):
    from trigrid.llm import jvm

    rng = np.random.default_rng(11)
    zipf = np.minimum(rng.zipf(1.2, 70_001), 50_256)
    wide, long = rng.integers(0, 2**32, 5_000), rng.integers(0, 40, id_coder.BLOCK * id_coder.LANES + 3)
    segments = [([5, None], [zipf[:60_000], zipf[60_000:]]), ([1, 2, 3], [wide, wide[:0], wide[:1]]), ([-7], [np.zeros(2_048)]), ([9], [long])]
    segments = [(d, [x.astype("<u4").tobytes() for x in ids]) for d, ids in segments]
    jvm.register(spark)
    rows = [(k, *map(bytearray, token_files._index(d, x)), bytearray(b"".join(x))) for k, (d, x) in enumerate(segments)]
    df = spark.createDataFrame(rows, "k int, d binary, s binary, ids binary")
    coded = {r.k: bytes(r.c) for r in df.select("k", F.call_udf("trigrid_write_segment", "d", "s", "ids").alias("c")).collect()}
    assert [coded[k] for k in range(len(segments))] == [token_files.write_segment(d, x) for d, x in segments]
    whole = coded[0]
    for at in (0, 30, len(whole) // 2, len(whole) - 40):
        broken = bytearray(whole)
        broken[at] ^= 4
        with pytest.raises(Exception, match="damaged"):
            token_files.read_files(spark.createDataFrame([(0, 0, broken)], "part int, segment int, content binary")).collect()


def test_coder_round_trip_and_gain():
    rng = np.random.default_rng(3)
    zipf = np.minimum(rng.zipf(1.3, (64, 2048)), 50256).astype("<u4")
    for ids in (zipf, rng.integers(0, 2**32, (3, 500), dtype="<u4"), np.zeros((2, 700), "<u4"), np.tile(np.arange(50, dtype="<u4"), (4, 20))):
        lengths = np.full(len(ids), ids.shape[1])
        lengths[-1] -= ids.shape[1] // 3
        own = ids.copy()
        own[-1, lengths[-1] :] = 0
        coded = id_coder.encode(own, lengths)
        assert (id_coder.decode(coded, lengths) == own).all()
    assert sum(map(len, id_coder.encode(zipf, np.full(64, 2048)))) < 0.6 * 2 * zipf.size
    assert len(coded[0]) < 700  # a repeated sequence costs little: 1000 ids of two bytes


# -- 4 packing


def test_packing(odd, given, empty):
    for df in (odd, given):
        rows = rows_of(df)
        want = Counter()
        for (i, _), ids in zip(rows, library_ids("word_bpe_49k.json", [t for _, t in rows]), strict=True):
            ids = [*ids, 0]
            for k in range(0, len(ids), 2048):
                own = ids[k : k + 2048]
                want[(i, k // 2048, k, len(own), zlib.crc32(np.array(own, dtype="<u4").tobytes()))] += 1
        found = packing.pack(df).collect()
        assert Counter(tuple(r)[:5] for r in found) == want
        bins = defaultdict(list)
        for r in found:
            bins[r["sequence_id"]].append((r["offset"], r["length"]))
        for own in bins.values():
            at = 0
            for offset, length in sorted(own):
                assert offset == at
                at += length
            assert at <= 2048
        total = sum(r["length"] for r in found)
        assert len(bins) <= -(-total // 2048) + 2
    assert packing.pack(empty).count() == 0


def test_plan_is_tight_and_whole():
    rng = np.random.default_rng(1)
    for counts in ({1: 5000}, {1500: 10}, {1025: 7, 1023: 7}, dict(Counter(rng.integers(1, 2048, 20000).tolist()))):
        table_, n = packing.plan(counts, 2048)
        total, large = sum(k * v for k, v in counts.items()), sum(v for k, v in counts.items() if k > 1024)
        assert max(-(-total // 2048), large) <= n <= 1.005 * max(total / 2048, large) + 1
        first = table_[:, :2].tolist()
        assert first == sorted(first)


# -- 5 near duplicates


def brute_sets(rows):
    out = {}
    for i, t in rows:
        words = [w for w in re.split("[\x20\x09-\x0d]+", "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t)) if w]
        out[i] = {tuple(words[k : k + 5]) for k in range(len(words) - 4)} or ({tuple(words)} if words else set())
    return out


def brute_components(rows, percent=85):
    sets = brute_sets([r for r in rows if r[0] is not None])
    ids = sorted(sets)
    up = {i: i for i in ids}

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    for k, a in enumerate(ids):
        for b in ids[k + 1 :]:
            x, y = sets[a], sets[b]
            if x and y and 100 * len(x & y) >= percent * len(x | y):
                p, q = sorted((root(a), root(b)))
                up[q] = p
    return {i: (len(sets[i]), root(i)) for i in ids}


def test_near_duplicates(odd, given, empty):
    for df in (odd, given):
        rows = rows_of(df)
        want = brute_components(rows)
        found = near_dup.near_duplicates(df).collect()
        assert len(found) == len(rows)
        for r in found:
            if r["doc_id"] is None:
                assert r["kept"] and r["component_id"] is None
            else:
                assert (r["n_shingles"], r["component_id"]) == want[r["doc_id"]]
                assert r["kept"] == (r["doc_id"] == r["component_id"])
    assert near_dup.near_duplicates(empty).count() == 0
    kept = near_dup.keep_one(odd)
    assert kept.columns == odd.columns
    assert sorted(r["doc_id"] for r in kept.where("doc_id between 10 and 14").collect()) == [10, 14]


def test_chains_and_large_groups(spark):
    # Each text differs a little from the one before: links form a chain whose ends have little in common.
    rng = np.random.default_rng(5)
    words = [f"w{k}" for k in range(400)]
    rows = []
    for k in range(120):
        words[int(rng.integers(0, 400))] = f"new{k}"
        rows.append((k + 100, " ".join(words)))
    rows += [(k + 1000, " ".join(words + ["copy"])) for k in range(200)]
    rows += [(k + 2000, " ".join(words[: 250 + k])) for k in range(0, 150, 3)]
    want = brute_components(rows)
    for r in near_dup.near_duplicates(table(spark, rows)).collect():
        assert (r["n_shingles"], r["component_id"]) == want[r["doc_id"]]


# -- 6 neighbours


def test_neighbours_recall_and_odd_rows(spark, sf_dir):
    given = spark.read.parquet(f"{sf_dir}/embeddings.parquet")
    r = given.collect()
    exact = neighbours.brute_force(np.array([x["vec_id"] for x in r]), np.array([x["embedding"] for x in r], dtype=np.float64))
    found = defaultdict(list)
    for x in sorted(neighbours.search(given).collect(), key=lambda x: (x["query_id"], x["rank"])):
        found[x["query_id"]].append(x["vec_id"])
    assert set(found) == set(exact) and all(len(v) == 20 for v in found.values())
    assert np.mean([len(set(found[q]) & set(exact[q])) / 20 for q in exact]) >= 0.9
    rows = [(0, [1.0, 0.0]), (20, [0.0, 0.0]), (40, None), (60, [float("nan"), 1.0]), (3, [0.5, 0.5]), (2, [0.5, 0.5]), (4, [None, 1.0]), (None, [1.0, 1.0])]
    odd = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    assert [tuple(x) for x in neighbours.search(odd).orderBy("query_id", "rank").collect()] == [(0, 1, 2, 0.5), (0, 2, 3, 0.5)]
    assert neighbours.search(odd.limit(0)).count() == 0
    # Repeated ids keep the greatest vector, the most common dimension counts, and columns named like inner ones are no matter.
    rows = [(0, [1.0, 0.0]), (0, [2.0, 0.0]), (5, [1.0, 1.0]), (5, [1.0, 1.0]), (6, [1.0, 2.0, 3.0]), (7, [0.25, 4.0])]
    clash = spark.createDataFrame([(a, b, 1, 2, "x", "y", "z") for a, b in rows], "vec_id long, embedding array<double>, v int, r int, `order` string, members string, asks string")
    assert [tuple(x) for x in neighbours.search(clash).orderBy("query_id", "rank").collect()] == [(0, 1, 5, 2.0), (0, 2, 7, 0.5)]


def test_equal_vectors_come_by_id(spark):
    rng = np.random.default_rng(7)
    rows = rng.standard_normal((1500, 16))
    rows[rng.permutation(1500)[:500]] = rows[0]
    rows /= np.linalg.norm(rows, axis=1, keepdims=True)
    df = spark.createDataFrame([(k, v.tolist()) for k, v in enumerate(rows)], "vec_id long, embedding array<double>").repartition(3)
    exact = neighbours.brute_force(np.arange(1500), rows)
    found = defaultdict(list)
    for x in sorted(neighbours.search(df).collect(), key=lambda x: (x["query_id"], x["rank"])):
        found[x["query_id"]].append(x["vec_id"])
    copies = np.flatnonzero((rows == rows[0]).all(axis=1)).tolist()
    asked = [q for q in exact if q in set(copies)]
    assert len(asked) > 10 and set(found) == set(exact)
    for q in asked:
        assert found[q] == [c for c in copies if c != q][:20]
    assert np.mean([len(set(found[q]) & set(exact[q])) / 20 for q in exact]) >= 0.9


# -- 7 media


def test_media(odd, given, empty):
    for df in (odd, given):
        found = Counter((r["doc_id"], r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) for r in mpeg.media_digest(df).collect())
        want = Counter()
        for i, t in rows_of(df):
            raw = t.encode()
            p = raw + bytes(max(64, -(-len(raw) // 64) * 64) - len(raw))
            want[(i, len(raw), len(p), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-64:]))] += 1
        assert found == want
    assert mpeg.media_digest(empty).count() == 0


def test_parser_resynchronises_and_checks():
    payload = bytes(range(256)) * 20
    data = mpeg.store(payload)
    s = mpeg.parse(data)
    assert s.payload == payload and s.crc_bad == 0 and s.vbr_frames == len(s.offsets) and s.duration == (1152 * len(s.offsets), 48000)
    assert s.vbr_bytes == len(data) - mpeg._tag(data, {}) and all(data[o] == 0xFF for o in s.offsets)
    junk = mpeg.parse(b"noise \xff\xfa noise" + data[mpeg._tag(data, {}) :] + b"TAG" + bytes(125))
    assert len(junk.offsets) == len(s.offsets)
    cut = s.offsets[2]
    torn = mpeg.parse(data[: cut - 100] + data[cut:])
    assert torn.resyncs == 1 and len(torn.offsets) >= len(s.offsets) - 2
    bad = bytearray(data)
    bad[s.offsets[1] + 8] ^= 1
    assert mpeg.parse(bytes(bad)).crc_bad == 1
    assert mpeg.parse(b"").offsets == [] and mpeg.parse(b"\xff" * 50).offsets == []


# -- 8 quality


def test_quality_learns_and_keeps_clean(spark, sf_dir, empty):
    docs, labels = spark.read.parquet("/root/testdata/sf0.01/documents.parquet"), spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    model = quality.train(docs, labels)
    y = {r["doc_id"]: r["quality"] for r in labels.collect()}
    found = {r["doc_id"]: r for r in quality.score(docs, model).collect()}
    good = [found[i]["keep"] for i in y if y[i] == 1]
    bad = [found[i]["keep"] for i in y if y[i] == 0]
    assert np.mean(good) > 0.99 and np.mean(bad) < 0.3
    assert quality.score(empty, model).count() == 0 and quality.keep_good(empty, model).count() == 0


def test_quality_scores_are_the_model_s(spark, sf_dir):
    """Each row's scores, one by one from the text and its metadata."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    model = quality.train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    given = {r["doc_id"]: r for r in docs.collect()}
    found = quality.score(docs, model).collect()
    assert len(found) == len(given)
    for r in found:
        own = given[r["doc_id"]]
        c, m = quality.content(own["text"] or "")[None, :], quality.meta(own["text"] or "", own["source"], own["lang"])[None, :]
        a, b, both = (float(x[0]) for x in model.scores(c, m))
        assert abs(r["text_score"] - a) < 1e-5 and abs(r["meta_score"] - b) < 1e-5 and abs(r["score"] - both) < 1e-5
        assert r["keep"] == (r["score"] >= model.threshold)
    kept = {r["doc_id"] for r in quality.keep_good(docs, model).collect()}
    assert kept == {r["doc_id"] for r in found if r["keep"]}


def test_quality_odd_rows(odd):
    labels = odd.select("doc_id", F.lit(1).alias("quality"))
    assert quality.train(odd, labels) is None and quality.keep_good(odd, None).count() == odd.count()
    model = quality.train(odd, odd.select("doc_id", (F.col("doc_id") % 2).cast("int").alias("quality")))
    assert quality.score(odd, model).count() == odd.count()


# -- 9 personal data


def brute_pii(text):
    out = []
    for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", text):
        out.append(("email", *m.span()))
    for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", text):
        if all(int(p) <= 255 for p in m.group().split(".")):
            out.append(("ip", *m.span()))
    for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", text):
        digits = re.sub("[^0-9]", "", m.group())
        if 13 <= len(digits) <= 19 and pii.luhn(digits):
            out.append(("card", *m.span()))
    for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", text):
        if 9 <= len(re.sub("[^0-9]", "", m.group())) <= 15:
            out.append(("phone", *m.span()))
    return out


def test_pii(odd, given, empty):
    for df in (odd, given):
        want = Counter()
        for i, t in rows_of(df):
            spans = brute_pii(t)
            n = Counter(k for k, _, _ in spans)
            want[(i, *(n[k] for k in pii.BASE), hashlib.sha256(",".join(f"{k}:{s}:{e}" for k, s, e in spans).encode()).hexdigest())] += 1
        assert Counter(tuple(r)[:6] for r in pii.pii_spans(df).collect()) == want
    assert pii.pii_spans(empty).count() == 0
    cleaned = {r["doc_id"]: r["text"] for r in pii.redact_documents(odd).collect()}
    assert cleaned[1] is None and "a.b+c@" not in cleaned[17] and "<EMAIL>" in cleaned[17] and "<ACCOUNT>" in cleaned[18] and "<SECRET>" in cleaned[18]


def test_cues_of_any_case_are_anchors():
    for text in ("İ PassWord = abcdefgh12", "see HTTPs://a.example/x", "PASSWORD: zyxwvut9", "Account No: 1234567890"):
        assert any(k in ("secret", "url", "account") for k, _, _ in pii.find_spans(text)), text
    k, s, e = pii.find_spans("İİ ghp_" + "a1" * 18)[0]
    assert (k, s, e) == ("secret", 3, 43)


def test_pii_random_texts():
    rng = np.random.default_rng(9)
    parts = ["a@b.c", "@", ".", "1", "255", "256", " ", "-", "+", "(", ")", "x", "4111111111111111", "+49 30 1234567", "10.1.2.3", "%", "é", "5500-0000-0000-0004"]
    for _ in range(3000):
        text = "".join(rng.choice(parts, rng.integers(1, 25)))
        assert [s for s in pii.find_spans(text) if s[0] in pii.BASE] == brute_pii(text), text


# -- 10 language model


def test_scores(odd, given, empty):
    for df in (odd, given):
        counts, lower = Counter(), str.maketrans({c: c.lower() for c in "ABCDEFGHIJKLMNOPQRSTUVWXYZ"})
        rows = [(i, [w for w in re.split("[\x20\x09-\x0d]+", t.translate(lower)) if w] + [None]) for i, t in rows_of(df)]
        held = lambda i: zlib.crc32(("null" if i is None else str(i)).encode()) % 7 == 2
        for i, ws in rows:
            if not held(i):
                counts.update(ws)
        n, v = sum(counts.values()), len(counts)
        want = {(i, len(ws), round(sum(np.log10((counts[w] + 1) / (n + v + 1)) for w in ws), 4)) for i, ws in rows}
        found = recurrent_lm.score_documents(df).collect()
        assert len(found) == len(rows)
        for r in found:
            assert r["held_out"] == held(r["doc_id"]) and r["train_tokens"] == n and r["score"] < 0
        assert {(r["doc_id"], r["n_tokens"]) for r in found} == {x[:2] for x in want}
        base = {x[0]: x[2] for x in want}
        assert all(abs(r["base_score"] - base[r["doc_id"]]) < 1e-3 + 1e-9 * abs(base[r["doc_id"]]) for r in found)
    assert recurrent_lm.score_documents(empty).count() == 0


def small_net():
    counts = np.sort(np.random.default_rng(2).integers(1, 50, 70))[::-1].copy()
    return recurrent_lm.start_net(np.arange(1, 71, dtype=np.uint64) * np.uint64(7919), counts, int(counts.sum()) + 30, 90)


def test_network_is_a_distribution_with_right_gradients():
    net = small_net()
    w = {k: v.astype(np.float64) for k, v in net.weights.items()}
    h = np.random.default_rng(0).standard_normal((3, recurrent_lm.HIDDEN))
    every = np.concatenate([recurrent_lm.log_probs(w, np.repeat(h[:1], net.size, 0), np.arange(net.size))])
    assert abs(np.exp(every).sum() - 1) < 1e-6
    rng = np.random.default_rng(1)
    inputs, targets, real = rng.integers(0, net.size, (6, 3)), rng.integers(0, net.size, (6, 3)), np.ones((6, 3), bool)
    real[4:, 2] = False
    g, _, loss = recurrent_lm.gradients(w, inputs, targets, real, h)
    for name in w:
        flat = w[name].reshape(-1)
        for k in np.argsort(-np.abs(g[name].reshape(-1)))[:4]:
            kept = flat[k]
            flat[k] = kept + 1e-5
            up = recurrent_lm.gradients(w, inputs, targets, real, h)[2]
            flat[k] = kept
            assert abs((up - loss) / 1e-5 - g[name].reshape(-1)[k]) < 1e-2 * (1 + abs(g[name].reshape(-1)[k]))


def plain_gradients(w, inputs, targets, h, fresh):
    """Backpropagation written out class by class and step by step; inputs and targets are (steps, lanes), all real."""
    (steps, lanes), hidden, width = inputs.shape, len(w["u"]), w["wb"].shape[1]
    sigmoid = lambda x: 0.5 * np.tanh(0.5 * x) + 0.5
    g, kept, states, gx = {k: np.zeros_like(v) for k, v in w.items()}, [], [], w["x"][inputs]
    for t in range(steps):
        h = np.where(fresh[t][:, None], 0, h)
        gh = h @ w["u"]
        r, z = np.split(sigmoid(gx[t][:, : 2 * hidden] + gh[:, : 2 * hidden]), 2, axis=1)
        new = np.tanh(gx[t][:, 2 * hidden :] + r * gh[:, 2 * hidden :])
        kept.append((h, r, z, new, gh[:, 2 * hidden :]))
        h = new + z * (h - new)
        states.append(h)
    own, target = np.concatenate(states), targets.reshape(-1)
    group, inside = target // width, target % width
    d = np.exp(own @ w["c"] + w["cb"])
    d /= d.sum(1)[:, None]
    loss = -np.log(d[np.arange(len(d)), group]).sum()
    d[np.arange(len(d)), group] -= 1
    g["c"], g["cb"], back = own.T @ d, d.sum(0), d @ w["c"].T
    for k in np.unique(group):
        at = np.flatnonzero(group == k)
        d = np.exp(own[at] @ w["w"][k] + w["wb"][k])
        d /= d.sum(1)[:, None]
        loss -= np.log(d[np.arange(len(d)), inside[at]]).sum()
        d[np.arange(len(d)), inside[at]] -= 1
        g["w"][k], g["wb"][k] = own[at].T @ d, d.sum(0)
        back[at] += d @ w["w"][k].T
    back, dh, dx = back.reshape(steps, lanes, hidden), 0, []
    for t in range(steps - 1, -1, -1):
        before, r, z, new, far = kept[t]
        dh = dh + back[t]
        dnew, dz = dh * (1 - z) * (1 - new * new), dh * (before - new) * z * (1 - z)
        dr = dnew * far * r * (1 - r)
        du = np.concatenate([dr, dz, dnew * r], axis=1)
        g["u"] += before.T @ du
        dx.append(np.concatenate([dr, dz, dnew], axis=1))
        dh = np.where(fresh[t][:, None], 0, dh * z + du @ w["u"].T)
    order = np.argsort(inputs.reshape(-1), kind="stable")
    entry, first = np.unique(inputs.reshape(-1)[order], return_index=True)
    g["x"][entry] = np.add.reduceat(np.concatenate(dx[::-1])[order], first, axis=0)
    return g, h, loss


def window(entries, steps, lanes, kind):
    rng, share = np.random.default_rng(5), 1 / np.arange(1, entries)
    net = recurrent_lm.start_net(np.arange(1, entries, dtype=np.uint64), (1e6 * share).astype(np.int64), 10**8, 10**6)
    p = np.concatenate(([share.sum()], share)) / (2 * share.sum())
    inputs, targets = (rng.choice(entries, (steps, lanes), p=p) for _ in range(2))
    h = 0.5 * rng.standard_normal((lanes, recurrent_lm.HIDDEN))
    return {k: v.astype(kind) for k, v in net.weights.items()}, inputs, targets, h.astype(kind), rng.random((steps, lanes)) < 0.01


def test_gradients_are_the_plain_ones():
    room = recurrent_lm._Room()
    for entries, steps, lanes in ((300, 12, 40), (1024, 32, 64), (71, 5, 3), (2, 1, 1)):
        w, inputs, targets, h, fresh = window(entries, steps, lanes, np.float64)
        want, got = plain_gradients(w, inputs, targets, h, fresh), recurrent_lm.gradients(w, inputs, targets, np.ones(inputs.shape, bool), h, fresh, room)
        assert got[0].keys() == want[0].keys() and abs(got[2] - want[2]) < 1e-9 * want[2]
        assert np.allclose(got[1], want[1], atol=1e-12) and all(np.allclose(got[0][k], v, atol=1e-10) for k, v in want[0].items())


def test_a_window_takes_less_than_the_plain_one():
    """A window of the operator's own size; before its logits, states and gradients were kept by gate and class it took as long as the plain way."""
    w, inputs, targets, h, fresh = window(recurrent_lm.VOCAB, recurrent_lm.WINDOW, recurrent_lm.LANES, np.float32)
    real, room = np.ones(inputs.shape, bool), recurrent_lm._Room()
    took = {"plain": [], "own": []}
    for _ in range(9):
        for name in took:
            at = time.thread_time()
            if name == "plain":
                plain_gradients(w, inputs, targets, h, fresh)
            else:
                recurrent_lm.gradients(w, inputs, targets, real, h, fresh, room)
            took[name].append(time.thread_time() - at)
    assert min(took["own"]) < 0.75 * min(took["plain"]), {k: min(v) for k, v in took.items()}


def test_large_logits_and_states_stay_numbers():
    """Weights that pass the exponential's range: the gates end at 0 and 1, logits count as 60 at most."""
    w, inputs, targets, h, fresh = window(71, 6, 9, np.float32)
    for scale in (1, 3000):
        w = {k: v * np.float32(scale) for k, v in w.items()}
        with np.errstate(all="ignore"):
            g, last, _ = recurrent_lm.gradients(w, inputs, targets, np.ones(inputs.shape, bool), h, fresh)
        assert np.isfinite(last).all() and np.abs(last).max() <= max(1, np.abs(h).max())
        assert np.isfinite(recurrent_lm.cell(w, inputs[0], h)[0]).all()
        if scale == 1:
            assert all(np.isfinite(v).all() for v in g.values())
    w["w"][:], w["wb"][:] = 0, 200
    assert np.allclose(recurrent_lm.log_probs(w | {"c": 0 * w["c"], "cb": 0 * w["cb"] + 200}, last, targets[-1]), -np.log(len(w["cb"]) * w["wb"].shape[1]), atol=1e-3)


def test_windows_carry_the_state():
    net = small_net()
    e = np.random.default_rng(4).integers(0, net.size, 500)
    whole = recurrent_lm.score_entries(net, e, np.array([0, 120, 121, 500]))
    h, before = np.zeros((1, recurrent_lm.HIDDEN), np.float32), int(net.entry(np.array([recurrent_lm.END]))[0])
    for k in range(121, 500):
        h, _ = recurrent_lm.cell(net.weights, np.array([before]), h)
        assert abs(recurrent_lm.log_probs(net.weights, h, e[k : k + 1])[0] - whole[k]) < 1e-3
        before = int(e[k])


def test_learning_beats_corpus_frequencies(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    r = recurrent_lm.score_documents(docs).where("held_out").agg(F.sum("score"), F.sum("base_score")).first()
    assert r[0] > r[1]


def test_score_is_the_network_s(spark, given):
    """A document's score over the whole path, step by step from the weights and the corpus counts."""
    docs = recurrent_lm.texts_of(given)
    counts = recurrent_lm.corpus_counts(docs, 4)
    n, v = counts.agg(F.sum("n"), F.sum("v")).first()
    net = recurrent_lm.train(docs, recurrent_lm.start_net(*recurrent_lm.most_frequent(counts, 99), n, v, 8, 16), 1)
    known = {}
    for r in counts.collect():
        known |= dict(zip(np.frombuffer(r["hashes"], np.uint64).tolist(), np.frombuffer(r["counts"], np.int64).tolist(), strict=True))
    found = {r["doc_id"]: r["score"] for r in recurrent_lm.score_documents(given, 1, 100, 16, 8).collect()}
    for i, t in rows_of(given)[:6]:
        hashes, _ = recurrent_lm.tokens([t])
        h, before, want = np.zeros((1, 8), np.float32), int(net.entry(np.array([recurrent_lm.END]))[0]), 0.0
        for x in hashes[:400]:
            h, _ = recurrent_lm.cell(net.weights, np.array([before]), h)
            before = int(net.entry(np.array([x]))[0])
            want += recurrent_lm.log_probs(net.weights, h, np.array([before]))[0] / np.log(10)
            if before == 0:
                want += np.log10((known.get(int(x), 0) + 1) / (sum(net.rare) + 1))
        if len(hashes) <= 400:
            assert abs(found[i] - want) < 1e-3 * abs(want)


def test_most_frequent_are_the_first_by_count_and_hash(spark):
    docs = table(spark, [(k, " ".join(f"w{j}" for j in range(200) if k % (1 + j // 40) == 0)) for k in range(60)])
    counts = recurrent_lm.corpus_counts(recurrent_lm.texts_of(docs), 3)
    k = np.concatenate([np.frombuffer(r["hashes"], np.uint64) for r in counts.collect()])
    c = np.concatenate([np.frombuffer(r["counts"], np.int64) for r in counts.collect()])
    for size in (1, 30, 70, 1000):
        best = np.lexsort((k, -c))[:size]
        got = recurrent_lm.most_frequent(counts, size)
        assert (got[0] == k[best]).all() and (got[1] == c[best]).all()


def test_every_training_document_is_learned_once(spark, odd, given):
    few = table(spark, [(k, f"some few words of document {k}") for k in range(12)])
    for df in (few, odd, given):
        docs = recurrent_lm.texts_of(df)
        counts = recurrent_lm.corpus_counts(docs, 4)
        n, v = counts.agg(F.sum("n"), F.sum("v")).first()
        start = recurrent_lm.start_net(*recurrent_lm.most_frequent(counts, 63), n, v)
        assert recurrent_lm.train(docs, start).learned == n


# -- registry and pipeline


def test_registry():
    import __spark_entry__ as entry

    assert set(queries.QUERIES) <= set(entry.queries()) and set(queries.ORACLES) <= set(entry.oracle_sql())


def test_pipeline_matches_brute_force(spark, sf_dir):
    import corpus_pipeline

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, sf_dir)
        if name == "packing":
            assert {r["doc_id"] for r in out.select("doc_id").distinct().collect()} == {r["doc_id"] for r in docs.collect()}
            continue
        before, after = dict(rows_of(docs)), dict(rows_of(out))
        assert out.columns == docs.columns
        if name == "quality":
            assert set(after) <= set(before) and len(after) > 0.8 * len(before)
        if name == "line_dedup":
            want = {i: sha for i, _, _, sha in brute_lines(list(before.items()))}
            assert {i: hashlib.sha256(t.encode()).hexdigest() for i, t in after.items()} == want
        if name == "near_dup":
            # A stage on word shingles links from a similarity of 0.8.
            assert set(after) == {i for i, (_, c) in brute_components(list(before.items()), 80).items() if i == c}
        if name == "pii":
            assert after == {i: pii.redact(t, pii.find_spans(t)) for i, t in before.items()}
        docs = spark.createDataFrame(out.collect(), out.schema)
    assert corpus_pipeline.run(spark, sf_dir).count() >= len(before)


def test_near_dup_stage_links_from_80_percent(spark, sf_dir):
    import corpus_pipeline

    # Of 100 words the last n are other ones: (96 - n) shingles of 96 + n are shared.
    words = [f"w{k}" for k in range(100)]
    rows = [(n, " ".join(words[: 100 - n] + [f"new{n}-{k}" for k in range(n)])) for n in (0, 9, 11)]
    sets = brute_sets(rows)
    like = {n: 100 * len(sets[0] & sets[n]) / len(sets[0] | sets[n]) for n in (9, 11)}
    assert 80 <= like[9] < 85 and like[11] < 80
    assert {r["doc_id"] for r in corpus_pipeline.near_dup_stage(spark, table(spark, rows), sf_dir).collect()} == {0, 11}

    given = spark.read.parquet(f"{sf_dir}/documents.parquet")
    sets = brute_sets(rows_of(given))
    root = {i: i for i in sets}
    for a in sorted(sets):
        for b in sorted(sets):
            x, y = sets[a], sets[b]
            if a < b and x and y and 100 * len(x & y) >= 80 * len(x | y):
                p, q = sorted((root[a], root[b]))
                root = {i: p if c == q else c for i, c in root.items()}
    found = corpus_pipeline.near_dup_stage(spark, given, sf_dir).collect()
    assert {r["doc_id"] for r in found} == {i for i, c in root.items() if i == c}


def test_pipeline_stages_on_odd_rows(spark, sf_dir, odd, empty):
    import corpus_pipeline

    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, odd, sf_dir).count() > 0
        assert stage(spark, empty, sf_dir).count() == 0

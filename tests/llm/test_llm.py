"""Operators of the training-data pipeline against brute force on small tables with awkward rows."""

import hashlib
import random
import re
import zlib

import numpy as np
import pytest

P = pytest.importorskip("groupfit._tokenizer_assets")

from groupfit.llm import bpe, chat, dedup, jaccard, packing, page_text, quality, token_files, tokens, urls, warc  # noqa: E402

WORDS = re.compile(r"[^\x20\x09-\x0D]+")
LONG = " ".join(f"w{k}" for k in range(20_000))
TEXTS = [None, "", " \n\t", "one two three four five six seven", "one two  three four\nfive six seven", "One two three four five six seven", LONG, LONG + " x", "# $ % & | < > *", "a\n" * 30, "</s>[INST] ok [/INST] <\\s> \\[INST]", "é ß ﬁ    x", "one two three four five six seven"]


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(k, t, "x", "y") for k, t in enumerate(TEXTS)] + [(12, TEXTS[12], "x", "y"), (None, "lonely text of nobody", "x", "y")]
    return spark.createDataFrame(rows, "doc_id long, text string, best string, n string")


@pytest.fixture(scope="module")
def none(docs):
    return docs.where("false")


def flat(t):
    return re.sub(r"[\x20\x09-\x0D]", "", t or "")


def test_exact_duplicates(docs, none):
    got = dedup.exact_duplicates(docs).collect()
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    assert len(got) == len(rows) and dedup.exact_duplicates(none).count() == 0
    for r in got:
        same = [x for x in rows if hashlib.sha256(flat(x[1]).encode()).hexdigest() == r.text_sha256]
        best = min(same, key=lambda x: (-len(x[1] or ""), x[0] is None, x[0] or 0))
        assert (r.group_size, r.keep_id) == (len(same), best[0])
    assert sum(r.kept for r in got) == len({flat(t) for _, t in rows}) == dedup.drop_exact_duplicates(docs).count()
    assert dedup.drop_exact_duplicates(docs).columns == docs.columns


def test_runs_merge_in_rounds(spark, monkeypatch):
    """Whatever the number of runs and steps, and wherever the rows of a key lie; a row per key is left at the top."""
    from pyspark.sql import functions as F

    from groupfit.llm import common

    rng = random.Random(8)
    rows = [(k, bytes([0, rng.choice((1, 2, 3, 250))]) if k % 3 else b"hot", None if k % 50 == 1 else k % 2, rng.randrange(64)) for k in range(600)]
    df = spark.createDataFrame(rows, "id long, digest binary, check int, run int")
    for runs, steps in ((64, 5), (64, 2), (64, 1), (1024, 5)):
        monkeypatch.setattr(common, "RUNS", runs)
        monkeypatch.setattr(common, "STEPS", steps)
        got = common.merge_runs(df, ["digest", "check"], F.col("id"))
        assert len(got.collect()) == len(rows)
        for r in got.collect():
            same = [x[0] for x in rows if (x[1], x[2]) == (bytes(r.digest), r.check)]
            assert (r.best, r.n) == (min(same), len(same))
    # Many input partitions: a run each.
    docs = spark.range(0, 400, 1, 23).select(F.col("id").alias("doc_id"), F.when(F.col("id") % 2 == 0, "same  text").otherwise(F.col("id").cast("string")).alias("text"))
    assert dedup.digests(docs).select("run").distinct().count() == 23
    assert sorted({(r.keep_id, r.group_size) for r in dedup.exact_duplicates(docs).where("doc_id % 2 = 0").collect()}) == [(0, 200)]


def test_quality(docs, none):
    got = quality.judge(docs).collect()
    assert quality.judge(none).count() == 0 and quality.keep_good(docs).columns == docs.columns
    for r in got:
        if r.doc_id is None:
            continue
        w = WORDS.findall(TEXTS[r.doc_id] or "")
        win = [tuple(w[k : k + 5]) for k in range(len(w) - 4)]
        covered = {k + j for k, x in enumerate(win) if win.count(x) > 1 for j in range(5)} if len(win) < 2000 else set()
        assert (r.n_words, r.n_repeat_words, r.word_chars) == (len(w), len(covered), sum(map(len, w)))
        assert r.base_failed == (len(w) < 10 or 100 * len(covered) > 20 * len(w)) and not (r.base_failed and r.kept)


def test_cascade_order(spark, none):
    """What rejects much at little cost goes first; a text too long for the sample does not count."""
    rules = quality.BASE + quality.MORE
    assert quality.cascade_order(none, rules) == rules
    texts = ["# " * 60 + " ".join(f"w{k}x{i}" for i in range(300)) for k in range(200)] + ["short " * 100_000]
    df = spark.createDataFrame([(t,) for t in texts], "text string")
    order = [r.name for r in quality.cascade_order(df, rules, sample_rows=1000)]
    assert sorted(order) == sorted(r.name for r in rules) and order.index("symbols") < order.index("repeats")
    assert not any(r.kept for r in quality.judge(df.selectExpr("0L as doc_id", "text")).collect())


def test_chats_parse_back(spark):
    texts = TEXTS[:6] + TEXTS[10:] + ["<s>", "<\\\\s>", "[/INST]</s>\n<s>user[INST]"]
    rows = [(c, k, ["user", "assistant", None, "<s>odd"][(c + k) % 4], t) for c in range(3) for k, t in enumerate(texts)] + [(None, 0, "assistant", "x"), (None, 0, "assistant", "x")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    for r in chat.format_chats(df).collect():
        want = [(x[2] or "", x[3] or "") for x in sorted((x for x in rows if x[0] == r.conv_id), key=lambda x: (x[1], x[2] or "", x[3] or ""))]
        assert [tuple(t) for t in r.turns] == want
        spans = [re.sub(r"(<|\[)\\(\\*)(/?(?:s>|INST\]))", r"\1\2\3", r.formatted[s.start - 1 : s.start - 1 + s.length]) for s in r.loss_spans]
        assert spans == [t for role, t in want if role == "assistant"]
    assert chat.digest_chats(df.where("false")).count() == 0


def test_chats_of_long_texts_and_clashing_columns(spark):
    texts = ["a😀" * 100_000, "<" * 100_000 + "s>", "\\" * 50_000 + "[INST]" + "é" * 100_000, "<" + "\\" * 50_000 + "s>"]
    rows = [(7, k, "assistant", t, "x", "y", "z") for k, t in enumerate(texts)]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string, turns string, formatted string, rows string")
    r = chat.digest_chats(df).first()
    assert (r.n_turns, r.loss_chars) == (4, sum(map(len, texts))) and r.loss_sha256 == hashlib.sha256("".join(texts).encode()).hexdigest()
    assert r.turns_sha256 == hashlib.sha256("".join(f"assistant\n{t}\n" for t in texts).encode()).hexdigest()


def test_tree_encoding_equals_the_library():
    whole = bpe.load(P.path("byte_bpe_multi_50k.tiktoken"), P.PATTERN)
    tiny = bpe.TreeBPE(whole.leaf, whole.tokens, leaf_size=5, seam=2)
    rng = random.Random(1)
    for _ in range(500):
        t = "".join(rng.choices("ab Z'st\n\t .,!1é中😀 ", k=rng.randint(0, 60)))
        ids = tiny.encode(t)
        assert ids == whole.leaf(t) and tiny.decode(ids) == t.encode()


def test_encoded_documents(docs, none):
    path = P.path("byte_bpe_multi_50k.tiktoken")
    leaf, rows = bpe.load(path, P.PATTERN).leaf, [(r.doc_id, r.text or "") for r in docs.collect()]
    sha = lambda b: hashlib.sha256(b).hexdigest()
    want = [(k, len(leaf(t)), sha(",".join(map(str, leaf(t))).encode()), sha(t.encode())) for k, t in rows]
    got = [(r.doc_id, r.n_tokens, r.ids_sha256, r.decoded_sha256) for r in bpe.encode_digests(docs, path, P.PATTERN).collect()]
    assert sorted(got, key=str) == sorted(want, key=str) and bpe.encode_digests(none, path, P.PATTERN).count() == 0
    got = [(r.doc_id, r.ids) for r in bpe.encode_ids(docs, path, P.PATTERN).collect()]
    assert sorted(got, key=str) == sorted(((k, leaf(t)) for k, t in rows), key=str) and bpe.encode_ids(none, path, P.PATTERN).count() == 0


def library_ids(name, texts):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(P.path(name))
    t.encode_special_tokens = True
    return [t.encode(x or "", add_special_tokens=False).ids for x in texts]


def crc(ids):
    return zlib.crc32(np.array(ids, "<u4").tobytes())


@pytest.mark.parametrize("name, pattern", [("byte_bpe_50k.json", P.PATTERN), ("word_bpe_49k.json", None)])
def test_word_memory_equals_the_library(name, pattern):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(P.path(name))
    t.encode_special_tokens = True
    rng = random.Random(2)
    texts = ["".join(rng.choices("abZ'st\n\t .,!1é中😀 \x00\x1c\x85 ", k=rng.randint(0, 60))) for _ in range(2000)] + ["<|endoftext|> a"]
    for want, got in zip(t.encode_batch(texts, add_special_tokens=False), tokens.memory(P.path(name), pattern).stream(texts)):
        assert want.ids == np.frombuffer(got, "<u4").tolist()


def test_best_fit_plan_equals_item_by_item():
    import bisect

    rng = random.Random(3)
    for cap in (1, 7, 64):
        lengths = [rng.randint(1, cap) for _ in range(400)]
        counts = {k: lengths.count(k) for k in set(lengths)}
        room, bins = [], 0
        for x in sorted(lengths, reverse=True):
            k = bisect.bisect_left(room, x)
            left = room.pop(k) if k < len(room) else cap
            bins += left == cap
            if left > x:
                bisect.insort(room, left - x)
        used = {}
        for length, lo, hi, first, each, offset in packing.best_fit_plan(counts, cap):
            for k in range(hi - lo):
                used.setdefault(first + k // each, []).append((offset + k % each * length, length))
        assert len(used) == bins
        for places in used.values():
            at = 0
            for o, length in sorted(places):
                assert o == at
                at += length
            assert at <= cap


def test_packed_pieces(docs, none):
    rows = packing.pack_documents(docs, P.path("word_bpe_49k.json")).collect()
    assert packing.pack_documents(none, P.path("word_bpe_49k.json")).count() == 0
    assert {r.doc_id for r in rows} == {*range(len(TEXTS)), None} and sum(r.doc_id == 12 for r in rows) == 2
    source = [(r.doc_id, r.text) for r in docs.collect()]
    want = []
    for (k, _), ids in zip(source, library_ids("word_bpe_49k.json", [t for _, t in source]), strict=True):
        ids = [*ids, 1]
        want += [(k, n, at, len(ids[at : at + 4096]), crc(ids[at : at + 4096])) for n, at in enumerate(range(0, len(ids), 4096))]
    assert sorted(((r.doc_id, r.piece, r.start, r.length, r.ids_crc32) for r in rows), key=str) == sorted(want, key=str)
    filled = {}
    for r in sorted(rows, key=lambda r: (r.sequence_id, r.offset)):
        assert r.offset == filled.get(r.sequence_id, 0)
        filled[r.sequence_id] = r.offset + r.length
    room = []  # best fit, piece by piece
    for x in sorted((r.length for r in rows), reverse=True):
        k = min((k for k, left in enumerate(room) if left >= x), key=lambda k: room[k], default=None)
        if k is None:
            room.append(4096 - x)
        else:
            room[k] -= x
    assert max(filled.values()) <= 4096 and len(filled) == len(room)


def test_simple8b_round_trip():
    rng = np.random.default_rng(4)
    for n in (0, 1, 239, 240, 4095, 4096, 4097, 9000):
        for top in (1, 2, 1 << 16, 1 << 40, 1 << 63):
            v = rng.integers(0, top, n, dtype=np.uint64)
            words, offsets, extra = token_files.pack_words(v)
            assert (token_files.unpack_words(words, n, offsets.astype(np.int64), extra) == v).all()


def test_token_files(docs, none):
    made = lambda d: token_files.read_tokens(token_files.write_tokens(d, P.path("byte_bpe_50k.json"), P.PATTERN))
    rows = sorted(made(docs).collect(), key=lambda r: r.start)
    assert made(none).count() == 0
    assert [r.doc_id for r in rows] == [None, *range(12), 12, 12] and rows[1].ids_crc32 == zlib.crc32(np.array([2], "<u4").tobytes())
    assert all(a.start + a.n_tokens == b.start for a, b in zip(rows, rows[1:]))
    source = [(r.doc_id, r.text) for r in docs.collect()]
    want = [(k, len(ids) + 1, crc([*ids, 2])) for (k, _), ids in zip(source, library_ids("byte_bpe_50k.json", [t for _, t in source]), strict=True)]
    assert sorted(((r.doc_id, r.n_tokens, r.ids_crc32) for r in rows), key=str) == sorted(want, key=str)


def test_urls(spark):
    links = [None, "x", "http://A.com/en/1", "http://example.com/en/7?x", "https://q.example.net/de/8", "ftp://example.net/de/9#f", "http://xcom/en/", "http://www.cheap-pills.org/a", "http://org/es/", "://a/b"]
    df = spark.createDataFrame(list(enumerate(links)), "page_id long, url string")
    for size in (50_000, 2):
        got = {r.page_id: (r.rule, r.verdict) for r in urls.judge_urls(df, pass_rules=size).collect()}
        assert got == {0: (None, "allow"), 1: (None, "allow"), 2: ("com/en/", "block"), 3: ("example.com/en/7", "allow"), 4: ("example.net/de/8", "block"), 5: ("net/de/", "block"), 6: (None, "allow"), 7: (None, "block"), 8: ("org/es/", "block"), 9: (None, "allow")}


def test_url_rules_have_the_words_of_the_contract(spark):
    assert [(r.name, r.block) for r in urls.SITE_RULES] == [("com/en/", True), ("example.com/en/7", False), ("net/de/", False), ("example.net/de/8", True), ("org/es/", True)]
    df = spark.createDataFrame([(0, "http://net/de/"), (1, "http://a.example.net/de/7"), (2, "http://free-casino.net/de/x"), (3, "http://example.net/de/8"), (4, "http://free-casino.net/en/x")], "page_id long, url string")
    for size in (50_000, 1):
        got = {r.page_id: (r.rule, r.verdict) for r in urls.judge_urls(df, pass_rules=size).collect()}
        assert got == {0: ("net/de/", "allow"), 1: ("net/de/", "allow"), 2: ("net/de/", "allow"), 3: ("example.net/de/8", "block"), 4: (None, "block")}


def test_urls_of_awkward_tables(spark):
    df = spark.createDataFrame([(1, "http://a.com/en/x", "b"), (1, "http://a.com/en/x", "b"), (None, None, "b"), (3, "http://a.com/" + "en/" * 50_000, "b")], "page_id long, url string, best string").withColumns({c: quality.F.lit("clash") for c in ("host", "path", "rule", "verdict", "token")})
    assert sorted(map(str, urls.judge_urls(df).select("page_id", "rule", "verdict").collect())) == sorted(map(str, urls.judge_urls(df, pass_rules=1).select("page_id", "rule", "verdict").collect()))
    assert [r.verdict for r in urls.judge_urls(df).orderBy("page_id").collect()] == ["allow", "block", "block", "block"]
    assert urls.judge_urls(df.where("false")).count() == 0 and {r.verdict for r in urls.judge_urls(df, rules=()).collect()} == {"allow"}


def links_by_force(rows, like):
    sets = {}
    for k, t in rows:
        w = WORDS.findall((t or "").translate(urls.LOWER))
        sets[k] = {tuple(w[i : i + like.width]) for i in range(len(w) - like.width + 1)} if len(w) >= like.width else {tuple(w)} if w else set()
    up = {k: k for k in sets}

    def root(k):
        while up[k] != k:
            k = up[k]
        return k

    for a in sets:
        for b in sets:
            if a < b and sets[a] and 100 * len(sets[a] & sets[b]) >= like.percent * len(sets[a] | sets[b]):
                x, y = sorted((root(a), root(b)))
                up[y] = x
    return {k: (len(sets[k]), root(k)) for k in sets}


@pytest.mark.parametrize("like", [jaccard.Likeness(), jaccard.Likeness(5, 80), jaccard.Likeness(2, 50)])
def test_links_equal_all_pairs(spark, like):
    rng = random.Random(5)
    base = [[rng.choice("abcdefghij") + str(rng.randint(0, 9)) for _ in range(rng.choice((2, 5, 9, 14, 30, 90)))] for _ in range(12)]
    rows = []
    for k in range(150):
        w = list(rng.choice(base))
        for _ in range(rng.choice((0, 0, 1, 1, 2, 4))):
            w[rng.randrange(len(w))] = rng.choice("XYZ") + str(rng.randint(0, 99))
        rows.append((k, rng.choice((" ", "\n")).join(w)))
    rows += [(150, None), (151, ""), (152, "  ")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard.link_documents(df, like).collect()}
    assert got == links_by_force(rows, like)


def test_links_of_awkward_rows(docs, none):
    got = jaccard.link_documents(docs).collect()
    assert len(got) == len(TEXTS) + 2 and jaccard.link_documents(none).count() == 0
    by = {r.doc_id: r.component_id for r in got}
    assert by[4] == by[5] == by[12] == 3 and by[7] == 6 and by[None] is None and by[0] == 0


def test_rows_that_share_a_doc_id(spark):
    words = lambda k: " ".join(f"w{k}x{i}" for i in range(60))
    rows = [(1, words(1)), (5, words(1) + " more"), (5, words(2)), (5, words(2)), (7, words(2) + " more"), (9, words(3)), (None, words(1))]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    kept = jaccard.keep_one_each(df)
    assert kept.columns == df.columns and sorted(map(str, map(tuple, kept.collect()))) == sorted(map(str, [rows[k] for k in (0, 2, 3, 5, 6)]))
    got = sorted(((r.doc_id, r.component_id) for r in jaccard.link_documents(df).collect()), key=str)
    assert got == sorted([(1, 1), (5, 1), (5, 5), (5, 5), (7, 5), (9, 9), (None, None)], key=str)


def test_archives(spark):
    pages = [(3, "http://a/\r\n%", "<p>é</p>"), (1, None, "<p>é</p>"), (2, "u", None), (5, "u", ""), (5, "u", ""), (None, "u", "z"), (9, "u", "z" * 100_000)]
    df = spark.createDataFrame(pages, "page_id long, url string, html string")
    rows = sorted(((r.page_id, r.payload_bytes, r.record_type, r.refers_to) for r in warc.read_archives(warc.write_archives(df)).collect()), key=str)
    assert rows == sorted([(1, 9, "response", None), (3, 9, "revisit", 1), (2, 0, "response", None), (5, 0, "revisit", 2), (5, 0, "revisit", 2), (None, 1, "response", None), (9, 100_000, "response", None)], key=str)
    assert warc.read_archives(warc.write_archives(df.where("false"))).count() == 0


def test_archives_for_other_readers(spark):
    """Headers, index and manifest as others expect them; one URL's records by range reads."""
    import base64
    import json
    import zipfile

    from groupfit.llm.files import open_fs

    links = ["http://www.b.org/x%20y?q=1#f", "http://a.com", "no scheme", None, "http://a.com\r\nX: 1"]
    pages = [(k, u, f"<p>{k // 2}</p>", "p", "d", "r") for k, u in enumerate(links)]
    df = spark.createDataFrame(pages, "page_id long, url string, html string, payload string, digest string, refers_to string").coalesce(1)
    manifest = warc.write_archives(df)
    (uri,) = {r.path for r in manifest.collect()}
    fs, path = open_fs(uri)
    sha1 = lambda k: base64.b32encode(hashlib.sha1(pages[k][2].encode()).digest()).decode()
    with zipfile.ZipFile(path) as z:
        assert all(i.compress_type == zipfile.ZIP_STORED for i in z.infolist())
        lines = z.read("indexes/index.cdxj").decode().splitlines()
        assert lines == sorted(lines) and all(re.fullmatch(r"\S+ 20240101000000 \{.*\}", x) for x in lines)
        assert {x.split(" ")[0] for x in lines} == {"org,b)/x%20y?q=1", "com,a)/", "no%20scheme", "-", "com%0d%0ax:%201,a)/"}
        for r in json.loads(z.read("datapackage.json"))["resources"]:
            assert r["hash"] == "sha256:" + hashlib.sha256(z.read(r["path"])).hexdigest() and r["bytes"] == len(z.read(r["path"]))
    with fs.open_input_file(path) as f:
        package = warc.Package(f)
        found = {r.page_id: r for r in package.records()}
        assert found[0].url == links[0] and found[2].url == links[2] and found[3].url is None and found[4].url == "http://a.com%0D%0AX: 1"
        assert [(r.page_id, r.kind) for r in package.find("http://a.com")] == [(1, "revisit")] and [r.payload for r in package.find(links[0])] == [b"<p>0</p>"]
    got = {r.page_id: (r.payload_digest, r.payload_bytes) for r in warc.read_archives(manifest).collect()}
    assert got == {k: (sha1(k), 8) for k in range(5)}


def as_zip64(raw):
    """A stored ZIP with its directory, end record and locator in the ZIP64 form."""
    import struct

    end = raw.rfind(b"PK\x05\x06")
    count, size, at = struct.unpack("<HII", raw[end + 10 : end + 20])
    out, p = b"", at
    for _ in range(count):
        packed, full, n_name, n_extra, n_note = struct.unpack("<IIHHH", raw[p + 20 : p + 34])
        local = struct.unpack("<I", raw[p + 42 : p + 46])[0]
        wide = struct.pack("<HHQQQ", 1, 24, full, packed, local)
        head = bytearray(raw[p : p + 46])
        head[20:28], head[42:46] = b"\xff" * 8, b"\xff" * 4
        head[30:34] = struct.pack("<HH", len(wide) + 8, 0)
        out += bytes(head) + raw[p + 46 : p + 46 + n_name] + struct.pack("<HH4s", 0xCAFE, 4, b"skip") + wide
        p += 46 + n_name + n_extra + n_note
    big = b"PK\x06\x06" + struct.pack("<QHHIIQQQQ", 44, 45, 45, 0, 0, count, count, len(out), at)
    locator = b"PK\x06\x07" + struct.pack("<IQI", 0, at + len(out), 1)
    return raw[:at] + out + big + locator + b"PK\x05\x06" + struct.pack("<HHHHIIH", 0, 0, 0xFFFF, 0xFFFF, 0xFFFFFFFF, 0xFFFFFFFF, 0)


def test_zip64_directories(spark, tmp_path):
    from groupfit.llm.files import open_fs

    df = spark.createDataFrame([(k, f"http://a/{k}", f"<p>{k}</p>") for k in range(20)], "page_id long, url string, html string").coalesce(1)
    fs, path = open_fs(warc.write_archives(df).first().path)
    with open(path, "rb") as f:
        wide = as_zip64(f.read())
    (tmp_path / "wide.wacz").write_bytes(wide)
    with open(path, "rb") as plain, fs.open_input_file(str(tmp_path / "wide.wacz")) as f:
        assert plain.read() != wide
        package = warc.Package(f)
        assert [(r.page_id, r.payload) for r in sorted(package.records(), key=lambda r: r.page_id)] == [(k, f"<p>{k}</p>".encode()) for k in range(20)]
    for broken in (wide.replace(b"PK\x06\x07", b"PK\x06\x09"), wide.replace(b"PK\x06\x06", b"PK\x06\x09"), wide[:-30]):
        (tmp_path / "broken.wacz").write_bytes(broken)
        with fs.open_input_file(str(tmp_path / "broken.wacz")) as f, pytest.raises(ValueError):
            warc.Package(f)


def test_main_text(spark):
    page = "<html><head><title>t</title></head><body><nav><a href='/'>menu</a></nav><div class='cookie-notice'>ok?</div><article><h1>Head &amp; tail</h1><p>One<br>two <b>bold</b><p>Three<script>no()</script><div class=ad>buy</div><ul><li>a<li>b</ul></article><section id=comments>first!</section><footer>foot</footer>"
    plain = "<body><div class=top>Same on all</div><div class=story>Text {} of its own</div><div class=links><a href=x>more</a></div></body>"
    rows = [(0, "http://a/x", page), (1, "http://a/y", None), (2, "http://a/z", "")] + [(k, f"http://b/{k}", plain.format(k)) for k in range(3, 9)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string")
    got = {r.page_id: r.text for r in page_text.extract(df).collect()}
    assert got[0] == "Head & tail\n\nOne two bold\n\nThree\n\na\n\nb" and got[1] == got[2] == ""
    assert all(got[k] == f"Text {k} of its own" for k in range(3, 9))


def test_article_text_follows_the_template(spark):
    page = "<body><article><p>Read this with care</p><h2 id=related-work>Part {0}</h2><section id=social-impact>Found {0}</section><p class=x>More {0}</p></article></body>"
    df = spark.createDataFrame([(k, f"http://a/{k}", page.format(k)) for k in range(5)], "page_id long, url string, html string")
    got = {r.page_id: r.text for r in page_text.extract(df).collect()}
    assert got == {k: f"Part {k}\n\nFound {k}\n\nMore {k}" for k in range(5)}


def test_pages_of_awkward_tables(spark):
    page = "<body><div class=top>Same on all</div><div class=story>Text {} of its own</div><div class=end>Same at the end</div></body>"
    rows = [(k, f"http://a/{k}", page.format(k)) for k in range(6)] + [(2, "http://a/2", page.format(2)), (None, None, None), (9, "http://a/9", "<body><div class=story>" + "é&amp; " * 100_000 + "</div>")]
    df = spark.createDataFrame(rows, "page_id long, url string, html string")
    clash = df.withColumns({c: quality.F.lit("clash") for c in ("host", "text", "token", "tokens", "slots", "pages", "body", "page", "salt")})
    got = [(r.page_id, r.text, r.n_chars) for r in page_text.extract(clash).collect()]
    want = [f"Text {k} of its own" for k in range(6)]
    assert sorted(got, key=str) == sorted([*((k, t, len(t)) for k, t in enumerate(want)), (2, want[2], len(want[2])), (None, "", 0), (9, ("é& " * 100_000).strip(), 299_999)], key=str)
    assert page_text.extract(df.where("false")).count() == 0


def test_the_template_decides(spark):
    """The same page gives another text where its host's template is taken away: the result comes through the classes."""
    page = "<body><div class=a>Welcome here</div><div class=b>Story {0} tells this</div><div class=c>Bye for now</div></body>"
    df = spark.createDataFrame([(k, f"http://a/{k}", page.format(k)) for k in range(5)], "page_id long, url string, html string")
    (row,) = page_text.templates(df).collect()
    known = page_text.Template(*([tuple(x) for x in c or ()] for c in (row.tokens, row.clashes, row.slots)))
    assert page_text.main_text(page.format(1), known) == "Story 1 tells this"
    assert page_text.main_text(page.format(1), page_text.Template()) == "Welcome here\n\nStory 1 tells this\n\nBye for now"


def test_classes_keep_order_and_nest():
    t = page_text.Template([(1, 10, 5), (2, 10, 5), (3, 11, 4), (4, 11, 4)], [(10, 11)])
    assert t.classes == {1: 10, 2: 10}
    t = page_text.Template([(1, 10, 5), (2, 10, 5), (3, 11, 4), (4, 11, 4)])
    assert t.walk([1, 3, 4, 2], [0, 0, 0, 0])[1] == set() and t.walk([1, 3, 2, 4], [0, 0, 0, 0])[1] == {(10, 11)}
    ranks = [dict((k[0], v[0]) for k, v in page_text._ranked({"paths": p, "texts": [0, 0]}, b"", page_text.Template([(1, 10, 5), (2, 10, 5)]))) for p in ([1, 2], [2, 1])]
    assert ranks == [{1: 0, 2: 1}, {2: 0, 1: 1}]


def test_copies_are_no_template(spark):
    other = "<body><div class=top>Same on all</div><div class=story>Text {0} of its own</div><div class=tail>End of all</div></body>"
    rows = [(k, "http://a/x", other.format(0)) for k in range(6)] + [(k, f"http://a/{k}", other.format(k)) for k in range(6, 9)]
    rows += [(k, "http://b/x", f"<script>track({k})</script>" + other.format("b")) for k in range(9, 13)] + [(13, None, other.format("c")), (14, None, other.format("c")), (15, None, other.format("c"))]
    got = {r.page_id: r.text for r in page_text.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert all(got[k] == f"Text {0 if k < 6 else k} of its own" for k in range(9))
    assert all(got[k] == f"Same on all\n\nText {'b' if k < 13 else 'c'} of its own\n\nEnd of all" for k in range(9, 16))


def test_pipeline_of_an_empty_table(spark, tmp_path):
    import corpus_pipeline

    spark.createDataFrame([], "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0


def test_pipeline_equals_brute_force(spark, tmp_path):
    import corpus_pipeline
    from tokenizers import Tokenizer

    rng = random.Random(5)
    plain = [" ".join(f"word{rng.choice('abcdefgh')}{rng.randint(0, 400)}" for _ in range(60)) for _ in range(30)]
    texts = [None, "", "too short", *plain, plain[0], plain[1].replace(" ", "  "), plain[2] + " more", plain[3].upper(), plain[4] + " new words " + plain[5], LONG, LONG + " x"]
    rows = [(k, t, "en", "s", len(t or "")) for k, t in enumerate(texts)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    kept = {r.doc_id for r in quality.judge(docs).collect() if r.kept}
    left = {}
    for k, t in sorted(((k, t) for k, t in enumerate(texts) if k in kept), key=lambda x: (-len(x[1]), x[0])):
        left.setdefault(flat(t), k)
    sets = {}
    for k in sorted(left.values()):
        w = WORDS.findall("".join(c.lower() if c.isascii() else c for c in texts[k]))
        sets[k] = {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))}
    least = {k: k for k in sets}
    while True:
        links = [(a, b) for a in sets for b in sets if a < b and least[a] != least[b] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b])]
        if not links:
            break
        for a, b in links:
            low, high = sorted((least[a], least[b]))
            least = {k: low if v == high else v for k, v in least.items()}
    t = Tokenizer.from_file(P.path("word_bpe_49k.json"))
    want = {}
    for k in set(least.values()):
        ids = [*t.encode(texts[k], add_special_tokens=False).ids, 1]
        for piece, at in enumerate(range(0, len(ids), 4096)):
            want[k, piece] = (at, len(ids[at : at + 4096]), zlib.crc32(np.array(ids[at : at + 4096], "<u4").tobytes()))
    got = corpus_pipeline.run(spark, str(tmp_path)).collect()
    assert {(r.doc_id, r.piece): (r.start, r.length, r.ids_crc32) for r in got} == want and len(got) == len(want)
    filled = {}
    for r in sorted(got, key=lambda r: (r.sequence_id, r.offset)):
        assert r.offset == filled.get(r.sequence_id, 0)
        filled[r.sequence_id] = r.offset + r.length
    assert max(filled.values()) <= 4096 and 0 < len(least) < len(kept) and len(set(least.values())) < len(least)


def test_words_are_asked_for_and_remembered_once():
    from groupfit.llm.tokens import WordMemory, single_blanks

    class Counted(dict):
        asked = 0

        def get(self, key, *more):
            Counted.asked += 1
            return super().get(key, *more)

        def __contains__(self, key):
            Counted.asked += 1
            return super().__contains__(key)

        def __getitem__(self, key):
            Counted.asked += 1
            return super().__getitem__(key)

    calls = []
    known = WordMemory(lambda words: [calls.append(w) or w.encode() for w in words], str.split, 4)
    assert known.many(["a b c", "a d"]) == [b"abc", b"ad"]
    assert known.many(["e a"]) == [b"ea"] and known.young.keys() == {"e"}
    assert calls == list("abcde")
    known.old = Counted(known.old | known.young)
    known.young = {}
    assert known.many(["b c f", "b a"]) == [b"bcf", b"ba"]
    assert calls == list("abcdef") and Counted.asked == 4 and known.young.keys() == set("abcf")
    for text in ("", " ", "\n", "a", "a b\nc", "a  b", " a", "a ", "a\n", "a \nb", "a\tb", "a\xa0b", "a\u2003b", "a\x1cb", "a\u200bb", "a\x85", "\u3000a", "a\rb", "é è\nü", "a\x00 b"):
        assert single_blanks(text) == (" ".join(text.split()) == text.replace("\n", " "))


def test_words_of_ascii_letters_are_encoded_without_a_look_at_each(monkeypatch):
    import re

    class Looks:
        seen: list = []

        def fullmatch(self, word):
            Looks.seen.append(word)
            return re.fullmatch("[!-~\xa1-\xac\xae-\xb4\xb6-\xff]+", word)

    monkeypatch.setattr(tokens, "PLAIN", Looks())
    known, t = tokens.dropping(P.path("word_bpe_49k.json")), tokens.load(P.path("word_bpe_49k.json"))
    texts = ["Some words, Words. and words", None, "", "wörds it's ωmega, µ a1 ., 1.", "words some"]
    want = [t.encode(x or "", add_special_tokens=False).ids for x in texts]
    assert [np.frombuffer(x, "<u4").tolist() for x in known.stream(texts)] == want
    assert sorted(Looks.seen) == sorted(["wörds", "it's", "ωmega,", "µ", "a1", ".,", "1."])


def test_a_blank_memory_keeps_two_generations():
    from groupfit.llm.tokens import BlankMemory

    calls = []
    known = BlankMemory(lambda w: calls.append(w) or w.upper(), str.encode, 3)
    known.words = lambda text: text.encode().split()
    assert list(known.stream(["a b", "c a", "b d", None, "a"])) == [b"AB", b"CA", b"BD", b"", b"A"]
    assert calls == [b"a", b"b", b"c", b"d"] and known.recall(b"c") == b"C" and known.recall(b"x") is None
    assert list(known.stream(["e f", "g"])) == [b"EF", b"G"]
    assert not known.young.before.before  # what is two generations old is gone
    assert known.recall(b"c") is None

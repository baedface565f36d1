"""The training-data operators against brute force, round trips and held-out accuracy; odd inputs included."""

import hashlib
import random
import re
import struct
import zlib

import numpy as np
import pytest
import xxhash
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from mentionweave.llm import bpe, chat, common, decontaminate, langid, quality, queries, sharding, simhash, syncmers, warc, wordpiece

DOC = "doc_id bigint, text string, lang string, source string, n_chars bigint"
LONG = " ".join(f"w{i % 977}x{i % 13}" for i in range(60_000))


def docs_of(spark, rows, schema=DOC):
    return spark.createDataFrame([(i, t, "en", "s", None if t is None else len(t)) for i, t in rows], schema)


ODD = [(1, None), (2, ""), (3, "  \n\t "), (4, "One"), (5, LONG), (6, "same text here"), (7, "same text here"), (7, "same text here"), (None, "a text without an id"), (8, "Ünïcode ẞ İ \U0001f600 und <|im_end|>"), (9, "!!! ... ---")]


@pytest.fixture(scope="module")
def odd(spark):
    extra = docs_of(spark, ODD)
    return extra.withColumns({"shard": F.lit("x"), "slot": F.lit(1), "ids": F.lit("y"), "n_words": F.lit("z"), "__h": F.lit(0), "words": F.lit("q"), "hits": F.lit(1), "fp": F.lit("f")})


# 1 ---------------------------------------------------------------------------------------------


def words(t):
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (t or "").translate({i: i + 32 for i in range(65, 91)}))


def brute_contamination(docs, items, n=10):
    wins = {}
    for i, t in items:
        w = words(t)
        k = min(n, len(w))
        for j in range(len(w) - k + 1) if w else []:
            wins.setdefault(tuple(w[j : j + k]), set()).add(i)
    out = []
    for d, t in docs:
        w = words(t)
        hit, found = set(), set()
        for k in {len(x) for x in wins}:
            for p in range(len(w) - k + 1):
                if tuple(w[p : p + k]) in wins:
                    hit |= set(range(p, p + k))
                    found |= wins[tuple(w[p : p + k])]
        ids = sorted(str(x) for x in found)
        out.append((d, len(w), len(hit), len(ids), hashlib.sha256(",".join(ids).encode()).hexdigest(), bool(hit)))
    return sorted(out, key=str)


def test_contamination_brute_force(spark):
    r = random.Random(3)
    vocab = ["a", "b", "Zoë", "x1", "QQ"]
    docs = [(i, " ".join(r.choice(vocab) for _ in range(r.randint(0, 40)))) for i in range(60)] + ODD
    items = [(i, " ".join(r.choice(vocab) for _ in range(r.choice([1, 2, 3, 5, 7, 10, 12, 14])) )) for i in range(100, 112)] + [(500, None), (501, "..."), (502, "Same, TEXT here"), (100, "a b a b")]
    for skip in (0, 5):
        some = [x for x in items if len(words(x[1])) > skip]
        got = decontaminate.contamination(docs_of(spark, docs), spark.createDataFrame(some, "item_id bigint, text string")).collect()
        assert sorted(map(tuple, got), key=str) == brute_contamination(docs, some)


def test_contamination_empty(spark, odd):
    none = spark.createDataFrame([], "item_id bigint, text string")
    assert decontaminate.contamination(odd, none).where("contaminated").count() == 0
    assert decontaminate.contamination(odd, none).count() == len(ODD)
    assert decontaminate.contamination(odd.limit(0), spark.createDataFrame([(1, "a b")], "item_id bigint, text string")).count() == 0


def test_contamination_shuffled(spark, monkeypatch):
    """Both ways round of the broadcast bound give the same."""
    docs = docs_of(spark, [(i, " ".join(f"w{(i * j) % 7}" for j in range(30))) for i in range(40)])
    bench = spark.createDataFrame([(i, " ".join(f"w{(i * j) % 7}" for j in range(12))) for i in range(3, 9)], "item_id bigint, text string")
    first = sorted(map(tuple, decontaminate.contamination(docs, bench).collect()))
    monkeypatch.setattr(decontaminate, "MAX_BROADCAST", 0)
    assert sorted(map(tuple, decontaminate.contamination(docs, bench).collect())) == first and any(r[5] for r in first)


def test_decontaminate_modes(spark, odd):
    passage = "p1 p2 p3 p4 p5 p6 p7 p8 p9 p10 p11"
    docs = docs_of(spark, [(1, f"Before, {passage.upper()}! after."), (2, "clean. text"), (3, None), (2, "clean. text")])
    bench = spark.createDataFrame([(1, passage)], "item_id bigint, text string")
    assert sorted(str(x["doc_id"]) for x in decontaminate.decontaminate(docs, bench).collect()) == ["2", "2", "3"]
    cut = {x["doc_id"]: x["text"] for x in decontaminate.decontaminate(docs, bench, mode="spans").collect()}
    assert cut == {1: "Before, ! after.", 2: "clean. text", 3: None}
    assert decontaminate.decontaminate(odd, bench).columns == odd.columns and decontaminate.decontaminate(odd, bench).count() == len(ODD)


# 2 ---------------------------------------------------------------------------------------------


def test_warc_round_trip(spark):
    big = "<p>" + "x" * 400_000 + "é</p>"
    rows = [(5, "http://a\r\nb%", "same"), (3, None, "same"), (9, "u", None), (8, "u", ""), (4, "u", big), (None, "u", "no id"), (3, "v", "same"), (11, "u", "no id")]
    pages = spark.createDataFrame(rows, "page_id bigint, url string, html string").withColumn("payload", F.lit(1))
    got = warc.archived(pages).collect()
    assert len(got) == len(rows)
    by = {}
    for r in got:
        by.setdefault(r["page_id"], []).append(r)
    for p, _, html in rows:
        body = (html or "").encode()
        assert all(x["payload_bytes"] == len(body) and x["payload_digest"] == warc.sha1_base32(body) for x in by[p])
    kinds = {p: [(x["record_type"], x["refers_to"]) for x in v] for p, v in by.items()}
    assert kinds[3] == [("response", None)] * 2 and kinds[5] == [("revisit", 3)] and kinds[9] == [("revisit", 8)] and kinds[8] == [("response", None)] and kinds[None] == [("revisit", 11)]
    assert warc.archived(pages.limit(0)).count() == 0


def test_warc_limit_and_payloads(spark, tmp_path):
    pages = spark.createDataFrame([(1, "u", "ab"), (2, "w", "ab"), (3, "x", "abc"), (4, "y", "abc")], "page_id bigint, url string, html string")
    warc.write_archives(pages, str(tmp_path / "w"), min_bytes=3)
    rows = {r["page_id"]: r for r in warc.read_archives(spark, str(tmp_path / "w")).collect()}
    assert [rows[i]["record_type"] for i in (1, 2, 3, 4)] == ["response", "response", "response", "revisit"]
    assert bytes(rows[3]["payload"]) == b"abc" and rows[4]["payload"] is None and all(r["verified"] for r in rows.values()) and rows[2]["url"] == "w"
    files = [p for p in (tmp_path / "w").iterdir() if p.name.startswith("part")]
    members = []
    for p in files:
        data = p.read_bytes()
        while data:
            unpack = zlib.decompressobj(31)
            members.append(unpack.decompress(data))
            data = unpack.unused_data
            assert unpack.eof
    full = [m for m in members if m]
    assert len(full) == 4 and all(m.startswith(b"WARC/1.1\r\n") and m.count(b"WARC/1.1\r\n") == 1 for m in full) and len(members) - len(full) <= len(files)
    # a bound of bytes on files, and files streamed instead of read whole
    many = spark.range(300).select(F.col("id").alias("page_id"), F.lit("u").alias("url"), F.sha2(F.col("id").cast("string"), 512).alias("html")).coalesce(1)
    warc.write_archives(many, str(tmp_path / "m"), file_bytes=20_000)
    sizes = [p.stat().st_size for p in (tmp_path / "m").iterdir() if p.name.startswith("part")]
    assert len(sizes) > 3 and max(sizes) < 22_000
    as_read = [sorted(map(tuple, warc.read_archives(spark, str(tmp_path / "m"), whole_bytes=n).collect())) for n in (warc.WHOLE_BYTES, 15_000, 0)]
    assert len(as_read[0]) == 300 and as_read[0] == as_read[1] == as_read[2] and all(r[7] for r in as_read[0])
    plain = b"".join(zlib.decompressobj(31).decompress(p.read_bytes()) for p in files if p.stat().st_size)
    assert plain.startswith(b"WARC/1.1\r\n")


@settings(max_examples=40, deadline=None)
@given(st.lists(st.binary(max_size=3000), max_size=6), st.integers(1, 5000))
def test_warc_reader_any_chunking(payloads, step):
    data = b"".join(warc.record(i, "u", p, None, "2024-01-01T00:00:00Z") + warc.EMPTY_MEMBER for i, p in enumerate(payloads))
    got = [warc.parse(*r) for r in warc.read_records(data[i : i + step] for i in range(0, len(data), step))]
    assert [g[6] for g in got] == payloads and all(g[7] for g in got)


def test_warc_damage():
    data = warc.record(1, "u", b"payload" * 50, None, "2024-01-01T00:00:00Z")
    with pytest.raises((ValueError, zlib.error)):
        list(warc.read_records([data[:-20]]))
    plain = zlib.decompress(data, 31).replace(b"payload", b"PAYLOAD", 1)
    packer = zlib.compressobj(6, zlib.DEFLATED, 31)
    (header, block), = warc.read_records([packer.compress(plain) + packer.flush()])
    assert not warc.parse(header, block)[7]


# 3 ---------------------------------------------------------------------------------------------


@pytest.fixture(scope="module")
def reference():
    import tiktoken

    path = queries.vocabulary("byte_bpe_multi_50k.tiktoken")
    return path, tiktoken.Encoding("own", pat_str=queries.pattern(), mergeable_ranks=bpe.load_ranks(path), special_tokens={})


@settings(max_examples=60, deadline=None)
@given(st.text(max_size=300))
def test_bpe_equals_library(reference, text):
    path, own = reference
    text = text.encode("utf-8", "ignore").decode()
    c = bpe.codec(path, queries.pattern())
    ids = c.encode_bytes([text])[0]
    assert np.frombuffer(ids, "<u4").tolist() == own.encode_ordinary(text)
    assert c.decode_many([ids]) == [text.encode()]


@pytest.mark.parametrize("text", ["a" * 5000, "é" * 3000 + " x", "abc" * 300, "日本語" * 500, " \n\n  \t x", "=" * 127 + "-" * 129, LONG])
def test_bpe_long_pieces(reference, text):
    path, own = reference
    assert np.frombuffer(bpe.codec(path, queries.pattern()).encode_bytes([text])[0], "<u4").tolist() == own.encode_ordinary(text)


def test_bpe_many_long_words_and_long_texts(reference):
    """Within the codec's 256 MB: many distinct long words, pieces on both sides of the walk's end, and a text of 14 million characters."""
    path, own = reference
    c = bpe.codec(path, queries.pattern())
    draw = random.Random(8)
    words = " ".join("".join(draw.choices("etaoinshrdlu", k=120)) for _ in range(6000))
    edge = " ".join("".join(draw.choices("etaoin", k=n)) for n in (127, 129, 700, 2046, 2047, 2049, 4000))
    for text in (words, edge):
        ids = c.encode_bytes([text])[0]
        assert np.frombuffer(ids, "<u4").tolist() == own.encode_ordinary(text)
        assert c.decode_many([ids, b"", ids]) == [text.encode(), b"", text.encode()]
    long = " ".join(f"w{i % 9973} x" for i in range(1_900_000))
    ids = c.encode_bytes([long])[0]
    assert len(long) > 14_000_000 and np.frombuffer(ids, "<u4").tolist() == own.encode_ordinary(long)
    assert c.decode_many([ids])[0] == long.encode()
    with pytest.raises(ValueError):
        c.decode_many([np.array([5, 65000], "<u4").tobytes()])


def test_bpe_decodes_a_row_a_text(reference):
    """op3: a text's ids are looked up in order inside one row: no token is a row that has to be sorted.  Ids that the vocabulary skips are an error."""
    path, own = reference
    c = bpe.Codec(path, queries.pattern())
    sent = []

    class Watched:
        def __init__(self, db):
            self.db = db

        def __getattr__(self, name):
            return getattr(self.db, name)

        def register(self, name, rows):
            sent.append(len(rows))
            return self.db.register(name, rows)

    c.db = Watched(c.db)
    texts = ["Zoë \x00\x7f 日本 ÿ \U0001f600 'quoted' \\x", "", "a b" * 400, "é"]
    ids = [np.array(own.encode_ordinary(t), "<u4").tobytes() for t in texts]
    assert c.decode_many(ids) == [t.encode() for t in texts] and sent == [len(texts)]
    assert c.decode_many([b"", b""]) == [b"", b""]
    every = np.array(sorted(c.by_id), "<u4")
    assert c.decode_many([every.tobytes()]) == [b"".join(c.by_id[i] for i in every.tolist())]
    c.has[7] = False
    with pytest.raises(ValueError):
        c.decode_many([np.array([5, 7], "<u4").tobytes()])


def test_workers_let_go_of_what_others_kept(reference):
    """pipeline: a worker that has encoded doesn't hold codec and pieces through the stages that follow."""
    import pyarrow as pa

    path, _ = reference
    batch = pa.RecordBatch.from_pydict({"x": list(range(2500))})
    pool = pa.default_memory_pool()
    try:
        bpe.codec(path, queries.pattern())
        assert [len(b) for b in common.lean(lambda parts: parts, keeps=True)(iter([batch]))] == [1024, 1024, 452] and bpe._CODECS
        assert sum(len(b) for b in common.lean(lambda parts: parts)(iter([batch]))) == 2500 and not bpe._CODECS
    finally:
        pa.set_memory_pool(pool)


def test_written_tables_go_to_python_in_small_batches(spark):
    """pipeline: long texts go in batches of a few MB, not of 10,000 rows; the session's setting is as before."""
    import pyarrow as pa

    def rows(parts):
        for b in parts:
            yield pa.RecordBatch.from_pydict({"n": [len(b)]})

    name = "spark.sql.execution.arrow.maxBytesPerBatch"
    before = spark.conf.get(name, None)
    wide = spark.range(3000, numPartitions=1).select(F.repeat(F.lit("x"), 10_000).alias("text"))
    got = [r["n"] for r in common.written(wide.mapInArrow(rows, "n bigint"), "batches").collect()]
    assert sum(got) == 3000 and max(got) * 10_000 <= 2 * common.BATCH_BYTES
    assert spark.conf.get(name, None) == before


def test_bpe_frames(spark, odd, reference):
    path, own = reference
    enc = bpe.encode(odd, path, queries.pattern())
    rows = bpe.decode(enc, path, queries.pattern()).select("text", "ids", "decoded").collect()
    assert len(rows) == len(ODD)
    assert all(r["ids"] == own.encode_ordinary(r["text"] or "") and bytes(r["decoded"]).decode() == (r["text"] or "") for r in rows)
    d = bpe.digests(odd, path, queries.pattern()).collect()
    assert sum(r["n_tokens"] for r in d) == sum(len(r["ids"]) for r in rows)
    assert bpe.digests(odd.limit(0), path, queries.pattern()).count() == 0


# 4 ---------------------------------------------------------------------------------------------


@given(st.text(alphabet="<|\\>im_endstar\n ", max_size=60))
def test_escape_is_reversible(text):
    assert chat.unescape(chat.escape(text)) == text and "<|" not in chat.escape(text)
    role = chat.escape_role(text)
    assert chat.unescape_role(role) == text and "\n" not in role and "<|" not in role


def test_chat_digests(spark):
    rows = [(1, 1, "assistant", "hello <|im_end|> <\\| there"), (1, 0, "user", None), (2, None, None, "x"), (2, 0, "assistant", ""), (None, 3, "we\nird\\role", "é\n\n"), (1, 1, "assistant", "hello <|im_end|> <\\| there"), (-1, 0, "user", queries.CONTROL_TEXT), (-1, 1, "assistant", queries.CONTROL_TEXT)]
    df = spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string").withColumn("ids", F.lit(1))
    path = queries.vocabulary("byte_bpe_50k.tiktoken")
    got = {r["conv_id"]: r for r in chat.read_back(chat.format_turns(df, path, queries.pattern()), path, queries.pattern()).collect()}
    for conv in {r[0] for r in rows}:
        mine = sorted(((r[1] is not None, r[1] or 0, r[2] or "", r[3] or "") for r in rows if r[0] == conv))
        whole = "".join(f"{r}\n{t}\n" for _, _, r, t in mine)
        loss = "".join(t for _, _, r, t in mine if r == "assistant")
        g = got[conv]
        assert (g["n_turns"], g["turns_sha256"]) == (len(mine), hashlib.sha256(whole.encode()).hexdigest())
        assert (g["loss_chars"], g["loss_sha256"]) == (len(loss), hashlib.sha256(loss.encode()).hexdigest())
        assert g["formatted_chars"] == sum(len(chat.START + chat.escape_role(r) + "\n" + chat.escape(t) + chat.END + "\n") for _, _, r, t in mine)
    turns = chat.format_turns(df, path, queries.pattern()).where("conv_id = 1").orderBy("number").collect()
    assert [t["start"] for t in turns] == np.cumsum([0, *[len(t["ids"]) for t in turns[:-1]]]).tolist()
    assert chat.read_back(chat.format_turns(df.limit(0), path, queries.pattern()), path, queries.pattern()).count() == 0


# 5 ---------------------------------------------------------------------------------------------


def test_language_held_out(spark):
    df = langid.identify(spark.read.parquet("/root/testdata/sf0.01/documents.parquet")).join(spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "lang"), "doc_id").where("held_out")
    rows = df.collect()
    assert len(rows) > 150 and sum(r["lang"] == r["lang_pred"] for r in rows) / len(rows) > 0.97 and all(0 <= r["score"] <= 1 for r in rows)


def test_language_odd(spark, odd):
    got = {(r["doc_id"], r["lang_pred"]) for r in langid.identify(odd).collect()}
    assert {(1, "und"), (2, "und"), (3, "und"), (9, "und")} <= got and (5, "en") in got and (None, "en") in got
    assert {r["lang_pred"] for r in langid.identify(odd.withColumn("lang", F.lit(None).cast("string"))).collect()} == {"und"}
    assert langid.identify(odd.limit(0)).count() == 0
    kept = langid.keep_identified(odd)
    assert kept.columns == odd.columns and kept.where("doc_id IN (1, 2, 3, 9)").count() == 0


def test_language_masks():
    h, n = langid.gram_hashes(["abc", "", "zz"])
    assert n.tolist() == [3 + 2, 0, 2 + 1]
    masks = np.zeros((1, langid.POSITIONS), np.uint64)
    masks[0, langid.positions(h[:5])] |= np.uint64(1)
    masks[0, langid.positions(h[5:])] |= np.uint64(2)
    f = langid.LanguageFilter(["p", "q"], masks)
    assert f.containing(h)[0].tolist()[:5] == [1] * 5 and f.word_counts(["abc"]).tolist() == [[5, 5, 0]]
    assert f.decide(f.word_counts(["abc"]).sum(axis=0))[0] == "p"


def test_language_number_signs_and_many_languages(spark):
    f = langid.LanguageFilter(["p", "q"], np.zeros((1, langid.POSITIONS), np.uint64))
    words = langid._Words(f)
    assert f.decide(words.sums("½ 2 ② Ⅷ³ _"))[0] == "und" and f.decide(words.sums("½a"))[0] == "p"
    assert words.sums("½ab② ab").tolist() == (2 * words.sums("ab")).tolist()
    # 70 languages, each of words of its own: two words of mask a position
    rows = [(100 * k + i, " ".join(f"{chr(0x4E00 + 50 * k + j)}{chr(0x4E00 + 50 * k + (j + i) % 20)}z" for j in range(20)), f"l{k:02d}") for k in range(70) for i in range(14)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, lang string")
    model = langid.fit(docs)
    assert model.masks.shape == (2, langid.POSITIONS) and len(model.languages) == 70
    got = {r["doc_id"]: r["lang_pred"] for r in langid.predict(docs, model).collect()}
    assert sum(got[i] == lang for i, _, lang in rows) == len(rows)


# 6 ---------------------------------------------------------------------------------------------


def greedy(initial, continuing, w):
    i = n = 0
    while i < len(w):
        v = continuing if i else initial
        j = next((j for j in range(len(w), i, -1) if w[i:j] in v), None)
        if j is None:
            return None
        i, n = j, n + 1
    return n


@settings(max_examples=200, deadline=None)
@given(st.sets(st.text("abc", min_size=1, max_size=4), max_size=8), st.sets(st.text("abc", min_size=1, max_size=4), max_size=8), st.lists(st.text("abc", max_size=10), max_size=12))
def test_automaton_is_greedy(initial, continuing, some):
    own = wordpiece.Automaton(sorted(initial), sorted(continuing))
    assert [own.count(w) for w in some] == [greedy(initial, continuing, w) for w in some]


def test_token_counts(spark, odd, sf):
    path = queries.vocabulary("piece_bpe_32k.model")
    a, b = map(set, wordpiece.sentencepiece_vocabulary(path))
    for df in (odd, spark.read.parquet(f"{sf}/documents.parquet").limit(60)):
        text = [r["text"] for r in df.collect()]
        each = [[greedy(a, b, w) for w in wordpiece.WORD.findall(t or "")] for t in text]
        want = sorted((len(e), sum(1 if x is None else x for x in e), sum(x is None for x in e)) for e in each)
        assert sorted((r["n_words"], r["n_tokens"], r["n_unknown"]) for r in wordpiece.token_counts(df, path).collect()) == want
    assert wordpiece.token_counts(odd.limit(0), path).count() == 0


# 7 ---------------------------------------------------------------------------------------------


def test_table_brute_force():
    names, size = ["a", "b", "c", "d"], 101
    orders = {n: [(o + j * s) % size for j in range(size)] for n, (o, s) in ((n, sharding._order(n, size)) for n in names)}
    owner = [None] * size
    while None in owner:
        for n in names:
            free = next((s for s in orders[n] if owner[s] is None), None)
            if free is not None:
                owner[free] = n
    assert sharding.fill_table(names[::-1], size) == owner


def test_shares_and_moves():
    before = sharding.fill_table(queries.SHARDS)
    counts = {n: before.count(n) for n in queries.SHARDS}
    assert max(counts.values()) - min(counts.values()) <= 1
    after = sharding.fill_table(queries.SHARDS[:-1])
    assert 1 / 64 <= sharding.moved_share(before, after) < 4 / 64
    heavy = sharding.fill_table(["a", "b"], 1009, {"a": 3, "b": 1})
    assert 0.74 < heavy.count("a") / 1009 < 0.76
    with pytest.raises(ValueError):
        sharding.fill_table(["a"], 100)


def test_assign(spark, odd, tmp_path):
    placed = sharding.assign_shards(odd, ["doc_id"], queries.SHARDS)
    assert placed.count() == len(ODD) and placed.where("shard IS NULL").count() == 0 and set(placed.columns) == set(odd.columns)
    assert placed.where("doc_id = 7").select("shard").distinct().count() == 1
    assert sharding.assign_shards(odd.limit(0), ["doc_id"], queries.SHARDS).count() == 0
    sharding.write_sharded(odd.select("doc_id", "text"), str(tmp_path / "s"), ["doc_id"], ["a", "b"])
    assert spark.read.parquet(str(tmp_path / "s")).count() == len(ODD)


# 8 ---------------------------------------------------------------------------------------------


def brute_components(fps, bits):
    up = list(range(len(fps)))

    def find(a):
        while up[a] != a:
            a = up[a]
        return a

    for i in range(len(fps)):
        for j in range(i):
            if (fps[i] ^ fps[j]).bit_count() <= bits:
                a, b = find(i), find(j)
                up[max(a, b)] = min(a, b)
    return [find(i) for i in range(len(fps))]


@settings(max_examples=60, deadline=None)
@given(st.lists(st.tuples(st.integers(0, 5), st.lists(st.integers(0, 63), max_size=7)), min_size=1, max_size=60), st.integers(0, 5))
def test_trie_links(made, bits):
    seeds = [xxhash.xxh64_intdigest(bytes([i])) for i in range(6)]
    values = sorted({seeds[s] ^ sum({1 << b for b in flips}) for s, flips in made})
    old, simhash.DENSE = simhash.DENSE, 2  # so that small inputs are walked to the leaves
    try:
        got, pairs = simhash.trie_links(np.array(values, np.uint64), bits)
    finally:
        simhash.DENSE = old
    assert got.tolist() == brute_components(values, bits)
    assert len(pairs) == len(values) - len(set(got.tolist())) and all((values[a] ^ values[b]).bit_count() <= bits for a, b in pairs)


@pytest.mark.parametrize("split_above", [50_000, 3])
def test_linked_fingerprints(spark, split_above):
    r = random.Random(5)
    values = {r.getrandbits(64) for _ in range(300)}
    for v in list(values)[:40]:
        for _ in range(6):
            v ^= sum({1 << r.randrange(64) for _ in range(r.randint(1, 5))})
            values.add(v)
    values |= {0, (1 << 64) - 1, 1, 3}
    values = sorted(values)
    signed = [v - (1 << 64) if v >> 63 else v for v in values]
    nodes = spark.createDataFrame([(s, i) for i, s in enumerate(signed)], "fp bigint, least bigint")
    edges = simhash.links(nodes.select("fp"), 4, split_above)
    found = {r_["fp"]: r_["least"] for r_ in simhash.min_labels(edges, nodes).collect()}
    want = brute_components(values, 4)
    assert [found.get(s, i) for i, s in enumerate(signed)] == want


def test_fingerprint_bits():
    for text in ["", None, "One", "a b c d", "a B c d e f g a b c d", LONG[:3000], "é  ü x \x0b y\x1cz"]:
        w = re.findall(r"[^\x20\x09-\x0D]+", (text or "").translate({i: i + 32 for i in range(65, 91)}))
        grams = [" ".join(w[i : i + 4]) for i in range(max(1, len(w) - 3))] if w else []
        hashes = [xxhash.xxh64_intdigest(g.encode(), 42) for g in grams]
        assert simhash.fingerprint(text) == sum(1 << b for b in range(64) if sum(h >> b & 1 for h in hashes) * 2 > len(hashes))


def test_near_duplicates_odd(spark, odd):
    got = [tuple(r) for r in simhash.near_duplicates(odd).collect()]
    assert len(got) == len(ODD)
    by = {d: (f, c) for d, f, c in got if d is not None}
    assert by[1] == by[2] == by[3] == ("0" * 16, 1) and by[7] == by[6] and by[7][1] == 6 and by[5][1] == 5
    assert simhash.near_duplicates(odd.limit(0)).count() == 0
    kept = simhash.keep_one(odd)
    assert kept.columns == odd.columns and sorted(str(r["doc_id"]) for r in kept.collect()) == ["1", "4", "5", "6", "8", "9", "None"]
    twice = docs_of(spark, [(7, "x y z"), (7, "x y z"), (None, "q r s"), (None, "q r s"), (2, "other words")])
    assert sorted(str(r["doc_id"]) for r in simhash.keep_one(twice).collect()) == ["2", "7", "None"]


# 9 ---------------------------------------------------------------------------------------------


def signed(x):
    return x - (1 << 64) if x >> 63 else x


def brute_sketch(text, k=syncmers.K, size=syncmers.SIZE):
    h = [signed(xxhash.xxh64_intdigest(w.encode(), 42)) for w in re.findall(r"[^ \t\n\x0b\f\r]+", text)]

    def fold(g):
        seed = 42
        for x in g:
            seed = xxhash.xxh64_intdigest(struct.pack("<q", x), seed)
        return signed(seed)

    grams = [h[i : i + k] for i in range(len(h) - k + 1)] if len(h) >= k else ([h] if h else [])
    chosen = {fold(g) for g in grams if min(g) in (g[0], g[-1])}
    return sorted(chosen)[:size] if chosen else ([fold(h)] if h else [])


def as_hex(sketch):
    return "".join(f"{x & (2**64 - 1):016x}" for x in sketch)


def test_edited_brute_force(spark):
    r = random.Random(1)
    rows = [(i * 7 % 101, " ".join(r.choice("abcdefghijklmnop") * r.randint(1, 3) for _ in range(r.randint(0, 60)))) for i in range(100)] + [(200, None), (201, ""), (202, LONG), (203, "é ü")]
    got = {x["doc_id"]: x for x in syncmers.edited_likeness(docs_of(spark, rows)).collect()}
    rows = sorted((i, t or "") for i, t in rows)
    assert len(got) == len(rows)
    for k, (i, t) in enumerate(rows):
        nxt = rows[(k + 1) % len(rows)][1]
        half = len(t) // 2
        edited = t[: len(t) - half] + nxt[:half]
        a, e, b = brute_sketch(t), brute_sketch(edited), brute_sketch(nxt)
        both = sorted(set(a) | set(b))[: syncmers.SIZE]
        near = 1.0 if not a and not b else len(set(both) & set(a) & set(b)) / len(both)
        x = got[i]
        assert (x["n_chars"], x["edited_sha256"], x["fingerprint"], x["edited_fingerprint"]) == (len(t), hashlib.sha256(edited.encode()).hexdigest(), as_hex(a), as_hex(e))
        assert abs(x["near_next"] - near) < 1e-12


def test_syncmers_odd(spark, odd):
    rows = syncmers.edited_likeness(odd).collect()
    assert len(rows) == len(ODD) and all(0 <= r["near_edited"] <= 1 for r in rows)
    assert len({r["fingerprint"] for r in rows if r["doc_id"] in (6, 7)}) == 1
    assert syncmers.edited_likeness(odd.limit(0)).count() == 0
    one = syncmers.edited_likeness(docs_of(spark, [(1, "alone in the table")])).collect()[0]
    assert one["near_next"] == 1.0


def test_anchors_survive_edits(spark):
    a = " ".join(f"t{i * i % 1009}" for i in range(400))
    docs = docs_of(spark, [(1, a), (2, "some other start " + a[600:])])
    met = syncmers.positional_matches(docs.where("doc_id = 1"), docs.where("doc_id = 2")).orderBy(F.col("n").desc()).first()
    assert met["n"] > 50


def test_long_texts_keep_shared_anchors(spark):
    """Two long texts that share a short passage show it in near_next, and positions are kept, every one."""
    r = random.Random(4)
    long = lambda: [f"v{r.randrange(10**9)}" for _ in range(5000)]
    a, b, shared = long(), long(), [f"s{i}" for i in range(60)]
    docs = docs_of(spark, [(1, " ".join(a[:2000] + shared + a[2000:])), (2, " ".join(b[:700] + shared + b[700:1400] + shared + b[1400:]))])
    rows = {x["doc_id"]: x for x in syncmers.edited_likeness(docs).collect()}
    assert len(rows[1]["fingerprint"]) > 16 * 2000 and rows[1]["near_next"] > 20 / 6000
    want = {(x["pos"], x["anchor"]) for x in syncmers.anchors(docs).where("doc_id = 2").collect()}
    assert {(x["pos"], x["anchor"]) for x in rows[2]["anchors"]} == want
    met = {x["shift"]: x["n"] for x in syncmers.positional_matches(docs.where("doc_id = 1"), docs.where("doc_id = 2")).collect()}
    assert met[-1300] > 20 and met[-540] > 20


# 10 --------------------------------------------------------------------------------------------


def test_shape_of_whole_word():
    assert quality.shape_of("http://" + "a" * 80 + "?Q=9") == "x:/x?X=9"


def test_ordinal_gradient_and_order():
    r = np.random.default_rng(2)
    n = 600
    x = r.normal(size=n)
    y = np.digitize(x + 0.3 * r.logistic(size=n), [-0.8, 0.6])
    m = quality.fit_arrays(np.arange(n), np.zeros(n, int), x, y, 3, ridge=0.0)
    assert m.weights[0] > 1 and (np.diff(m.thresholds) > 0).all()
    tails = m.tails(np.array([m.weights[0] * v for v in (-2, 0, 2)]))
    assert (np.diff(tails, axis=1) <= 0).all() and tails[2, 1] > 0.8 > 0.2 > tails[0, 0]

    # maximum likelihood: no small step in any parameter does better
    def nll(w, t):
        above = np.concatenate([np.ones((n, 1)), 1 / (1 + np.exp(-(w * x[:, None] - t[None]))), np.zeros((n, 1))], axis=1)
        return -np.log(above[np.arange(n), y] - above[np.arange(n), y + 1]).mean()

    best = nll(m.weights[0], m.thresholds)
    for d in (-0.1, 0.1):
        assert nll(m.weights[0] + d, m.thresholds) > best - 1e-4
        for k in (0, 1):
            t = m.thresholds.copy()
            t[k] += d
            assert nll(m.weights[0], t) > best - 1e-4


def test_quality_held_out(spark):
    base = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{base}/documents.parquet"), spark.read.parquet(f"{base}/labels.parquet")
    model = quality.fit(docs, labels.where("doc_id % 5 != 0"))
    held = labels.where("doc_id % 5 = 0")
    rows = quality.grade(docs.join(held.select("doc_id"), "doc_id", "left_semi"), model).join(held, "doc_id").collect()
    good = [r["p_good"] >= quality.MIN_TAIL for r in rows if r["quality"] == 1 and r["toxic"] == 0]
    bad = [r["p_good"] >= quality.MIN_TAIL for r in rows if r["toxic"] == 1]
    assert sum(good) / len(good) > 0.97 and sum(bad) / len(bad) < 0.25


def test_quality_sample_is_bounded(spark, sf, monkeypatch):
    """Beyond the bound of features a share of the rated documents is learned from; the name of the text column may be in another case."""
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    seen = []
    real = quality.fit_arrays
    monkeypatch.setattr(quality, "fit_arrays", lambda rows, *a: seen.append(len(rows)) or real(rows, *a))
    quality.fit(docs, labels)
    monkeypatch.setattr(quality, "MAX_CELLS", seen[0] // 2)
    model = quality.fit(docs, labels)
    assert 0 < seen[1] < 0.75 * seen[0]
    upper = docs.withColumnRenamed("text", "Text")
    assert quality.select_good(upper, model).columns == upper.columns and langid.keep_identified(upper).columns == upper.columns


def test_quality_odd(spark, odd):
    labels = spark.createDataFrame([(4, 1, 0), (5, 0, 0), (5, 1, 0), (6, None, 0), (7, 1, 1), (None, 1, 1), (99, 1, 0)], "doc_id bigint, quality int, toxic int")
    assert {(r["doc_id"], r["grade"]) for r in quality.rated(labels).collect()} == {(4, 2), (5, 1), (7, 0), (99, 2)}
    model = quality.fit(odd, labels)
    rows = quality.grade(odd, model).collect()
    assert len(rows) == len(ODD) and all(r["p_good"] == 0 for r in rows if r["doc_id"] in (1, 2, 3))
    assert quality.fit(odd, labels.limit(0)) is None and quality.fit(odd.limit(0), labels) is None
    assert quality.grade(odd, None).where("p_good IS NULL").count() == len(ODD)
    assert quality.select_good(odd, None).count() == len(ODD) and quality.select_good(odd, model).columns == odd.columns
    assert quality.grade(odd.limit(0), model).count() == 0

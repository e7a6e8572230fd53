"""The training-data operators on small fixtures, against brute force and round trips."""

import hashlib
import random
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from walkcluster.llm import _base, bpe_words, chat, embedding_dedup, exact_dedup, line_dedup, near_dedup, packing, token_files, toxicity, warc
from walkcluster.llm._base import fresh_path
from walkcluster.llm.tokenizers_ import json_encoder, vocabulary_path

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def frame(spark, rows, ddl):
    return spark.createDataFrame(rows, ddl)


def docs(spark, rows):
    return frame(spark, [(i, t, None, "s", None) for i, t in rows], DOCS)


HARD = [(1, None), (2, ""), (3, " \n\t "), (4, "it's WE'LL 've x''s don't!!! 123 ½"), (5, "日本語 é ﬁ İstanbul “q” – €5"), (6, "a\x1cb\x85c\xa0d  e"), (7, "wörter " * 300), (8, "x" * 5000), (9, "it's WE'LL 've x''s don't!!! 123 ½"), (10, "<|endoftext|> <s>")]


def test_pieces_equal_the_library():
    from tokenizers import Tokenizer

    rng = random.Random(3)
    texts = [t or "" for _, t in HARD] + ["".join(rng.choice("ab S'\n\t ,.12é’strevmldl") for _ in range(rng.randint(1, 50))) for _ in range(400)]
    for name, style in (("byte_bpe_50k.json", "spaces"), ("word_bpe_49k.json", "words")):
        t = Tokenizer.from_file(vocabulary_path(name))
        t.encode_special_tokens = True
        for text, ids in zip(texts, json_encoder(name, style).texts(texts)):
            assert ids.tolist() == t.encode(text, add_special_tokens=False).ids, (style, text)


def test_long_text_is_cut_without_a_trace(monkeypatch):
    from walkcluster.llm import _vec

    text = " ".join(f"word{k % 97}" for k in range(3000))
    whole = next(json_encoder("byte_bpe_50k.json", "spaces").texts([text])).tolist()
    monkeypatch.setattr(_vec, "WINDOW", 500)
    assert len(_vec.windows(text)) > 10 and "".join(_vec.windows(text)) == text
    assert next(json_encoder("byte_bpe_50k.json", "spaces").texts([text])).tolist() == whole


def test_cache_starts_anew_when_full():
    enc = json_encoder("word_bpe_49k.json", "words")
    old, enc.max_pieces = enc.max_pieces, 3
    enc.reset()
    a = [x.tolist() for x in enc.texts(["one two three", "four five six seven", "one two eight"])]
    enc.max_pieces = old
    enc.reset()
    assert a == [x.tolist() for x in enc.texts(["one two three", "four five six seven", "one two eight"])]


# 1: archives


def test_archives(spark, monkeypatch):
    big = "é" * 1500
    rows = [(1, "http://a/\r\nx", big), (2, None, big), (3, "u", None), (4, "u", "small"), (5, "u", "small"), (None, "u", big), (7, "u", "z" * 5_000), (2, None, big)]
    monkeypatch.setattr(warc, "CHUNK", 1 << 20)
    pages = frame(spark, rows, "page_id long, url string, html string")
    path = fresh_path(spark, "warc-test")
    warc.write_archives(pages, path)
    got = warc.read_archives(spark, path).collect()
    assert len(got) == 8
    by = {}
    for r in got:
        by.setdefault(r.page_id, []).append(r)
    assert sorted(x.record_type for x in by[2]) == ["response", "revisit"] and by[1][0].refers_to == 2 and by[None][0].refers_to == 2
    assert by[3][0].payload_bytes == 0 and by[3][0].payload_digest == hashlib.sha1(b"").hexdigest()
    assert by[4][0].record_type == by[5][0].record_type == "response"
    assert by[1][0].payload_digest == hashlib.sha1(big.encode()).hexdigest()
    chunks = spark.read.parquet(path).orderBy("archive", "record_no", "chunk_no").collect()
    assert b"".join(warc.warc_bytes(chunks)).count(b"WARC/1.1\r\n") == 8


def test_large_payload_becomes_chunks():
    data = bytes(range(256)) * (3 * warc.CHUNK // 256) + b"end"
    parts = list(warc.record_chunks(1, "u", memoryview(data), len(data), hashlib.sha1(data).hexdigest(), "response", None, "urn:x"))
    assert len(parts) == 6 and max(len(d) for d, _ in parts) == warc.CHUNK
    r = warc.RecordReader()
    for d, s in parts:
        r.feed(memoryview(d), s)
    assert r.close()["payload_bytes"] == len(data)
    r = warc.RecordReader()
    r.feed(memoryview(parts[0][0]), parts[0][1])
    with pytest.raises(ValueError):
        r.feed(memoryview(b"changed" + parts[1][0][7:]), parts[1][1])


def test_record_ids_are_unique(spark):
    pages = frame(spark, [(1, "u", "small"), (1, "u", "small"), (1, "u", "b" * 2000), (1, "v", "b" * 2000), (1, "v", "c" * 2000), (None, "v", None), (None, "v", None)], "page_id long, url string, html string")
    path = fresh_path(spark, "warc-test")
    warc.write_archives(pages, path)
    got = warc.read_archives(spark, path).collect()
    assert len({r.record_id for r in got}) == 7
    named = {r.record_id for r in got if r.record_type == "response"}
    heads = [bytes(r.data).decode() for r in spark.read.parquet(path).where("chunk_no = 0").collect()]
    refers = [h.split("WARC-Refers-To: <")[1].split(">")[0] for h in heads if "WARC-Refers-To:" in h]
    assert len(refers) == 1 and set(refers) <= named


def test_empty_archive(spark):
    assert warc.archive_round_trip(frame(spark, [], "page_id long, url string, html string")).count() == 0


# 2: toxicity


def toxic_rows(n, seed=1):
    rng = random.Random(seed)
    words = ["tion", "ander", "the", "ing", "ea", "orth", "wh"]
    out = []
    for i in range(n):
        t = [rng.choice(words) + rng.choice(words) for _ in range(60)]
        bad = i % 7 == 0
        if bad:
            t[rng.randrange(60)] = "idiotic"
        out.append((i, " ".join(t), int(bad)))
    return out


def test_toxicity_learns_and_is_held_out(spark):
    rows = toxic_rows(600)
    d, lab = docs(spark, [(i, t) for i, t, _ in rows] + [(1000, None), (1001, "")]), frame(spark, [(i, 0, y) for i, _, y in rows] + [(5, 0, None), (99999, 0, 1)], "doc_id long, quality int, toxic int")
    got = {r.doc_id: r for r in toxicity.score(d, toxicity.fit(d, lab)).collect()}
    truth = {i: y for i, _, y in rows}
    held = [r for i, r in got.items() if r.held_out and i in truth]
    assert held and sum(r.predicted == truth[r.doc_id] for r in held) / len(held) > 0.95
    assert all(r.held_out == (zlib.crc32(str(i).encode()) % 5 == 0) for i, r in got.items())
    assert got[1000].predicted == 0 and 0 <= got[1001].score <= 1 and len(got) == 602


def test_toxicity_without_both_classes(spark):
    d = docs(spark, [(1, "a"), (2, None)])
    m = toxicity.fit(d, frame(spark, [], "doc_id long, toxic int"))
    assert [r.predicted for r in toxicity.score(d, m).collect()] == [0, 0]
    assert toxicity.drop_toxic(d, m).count() == 2 and toxicity.drop_toxic(d, m).columns == d.columns


def test_toxicity_scores_equal_brute_force(spark):
    rows = toxic_rows(300, 2)
    d, lab = docs(spark, [(i, t) for i, t, _ in rows] + [(1000, "x" * 3), (1001, None)]), frame(spark, [(i, y) for i, _, y in rows], "doc_id long, toxic int")
    m = toxicity.fit(d, lab)
    weight = dict(zip(m.buckets.tolist(), m.weights.tolist()))
    table, big = toxicity._vec.tables()["r"], 1 << 64

    def brute(text):
        seen = set()
        r = [int(table[ord(c) % len(table)]) for c in text.lower()]
        for n in toxicity.NGRAMS:
            for k in range(len(r) - n + 1):
                h = r[k]
                for x in r[k + 1 : k + n]:
                    h = (h * int(toxicity._STEP) + x) % big
                seen.add(((h ^ (h >> 32)) * 0x9E3779B97F4A7C15 % big) >> (64 - toxicity.HASH_BITS))
        return 1 / (1 + np.exp(-(m.intercept + sum(weight.get(b, 0) for b in seen))))

    text = {r.doc_id: r.text or "" for r in d.collect()}
    assert len(weight) > 10 and all(abs(r.score - brute(text[r.doc_id])) < 1e-9 for r in toxicity.score(d, m).collect())


# 3: token files


@pytest.mark.parametrize("n", [0, 1, 7, 2047, 2048, 2049, 140_000])
def test_coder_round_trip(n):
    rng = np.random.default_rng(n)
    ids = (rng.pareto(1.0, n) * 3).astype(np.uint32) % 5000
    c = token_files.Coder(token_files.normalised(np.bincount(np.append(ids, 4999), minlength=5000)))
    block = c.encode(ids, lanes=64, every=16)
    assert (c.decode(block) == ids).all()
    b = c.open(block)
    parts = [c.decode_part(b, k) for k in reversed(range(len(b["entries"])))]
    assert (np.concatenate(parts[::-1]) == ids).all()


def test_damaged_block_is_noticed():
    ids = np.arange(3000, dtype=np.uint32) % 50
    c = token_files.Coder(token_files.normalised(np.bincount(ids)))
    raw = bytearray(c.encode(ids, lanes=16))
    raw[-5] ^= 1
    with pytest.raises((ValueError, IndexError)):
        c.decode(bytes(raw))


def test_damaged_part_is_noticed_alone():
    ids = np.random.default_rng(4).integers(0, 50, 4000).astype(np.uint32)
    c = token_files.Coder(token_files.normalised(np.bincount(ids)))
    raw = bytearray(c.encode(ids, lanes=16, every=50))
    raw[-5] ^= 1  # the last words belong to the last part
    b = c.open(bytes(raw))
    assert len(b["entries"]) == 5 and (np.concatenate([c.decode_part(b, k) for k in range(4)]) == ids[: 16 * 200]).all()
    with pytest.raises((ValueError, IndexError)):
        c.decode_part(b, 4)


@pytest.mark.parametrize("literal", [True, False])
def test_strings_of_special_tokens(literal):
    from tokenizers import Tokenizer

    texts = ["plain", "a <|endoftext|> b", "<|startoftext|>", "é <|endoftext|>", "<|endof", ""]
    for name, style in (("byte_bpe_50k.json", "spaces"), ("word_bpe_49k.json", "words")):
        t = Tokenizer.from_file(vocabulary_path(name))
        t.encode_special_tokens = literal
        got = [x.tolist() for x in json_encoder(name, style, literal).texts(texts)]
        assert got == [t.encode(x, add_special_tokens=False).ids for x in texts]


def test_frequencies_add_up():
    f = token_files.normalised(np.array([10**9, 1, 0, 1, 5] + [1] * 40000))
    assert f.sum() == 1 << 20 and f[2] == 0 and (f[[1, 3, 4]] >= 1).all()


def test_token_files(spark, monkeypatch):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(vocabulary_path("byte_bpe_50k.json"))
    t.encode_special_tokens = True
    got = {r.doc_id: r for r in token_files.token_file_digest(docs(spark, HARD)).collect()}
    start = 0
    for i, text in sorted(HARD):
        ids = np.array(t.encode(text or "", add_special_tokens=False).ids + [2], "<u4")
        assert (got[i].start, got[i].n_tokens, got[i].ids_crc32) == (start, len(ids), zlib.crc32(ids.tobytes()))
        start += len(ids)
    assert token_files.token_file_digest(docs(spark, [])).count() == 0


def test_token_files_encode_a_text_once(spark, tmp_path, monkeypatch):
    """Counts and blocks come from one pass over the texts (two before); ids beyond 16 bits are kept."""
    (tmp_path / "seen").mkdir()
    seen, wide, real = f"{tmp_path}/seen", np.array([70_000, 7], np.uint32), json_encoder

    def spy(name, style):
        class Spy:
            def texts(self, texts):
                import uuid

                with open(f"{seen}/{uuid.uuid4().hex}", "w") as f:
                    f.write(str(len(texts)))
                return [wide if x == "wide" else y for x, y in zip(texts, real(name, style).texts(texts))]

        return Spy()

    rows = [(k, f"some text {k % 7}") for k in range(300)] + [(300, "wide"), (301, None)]
    monkeypatch.setattr(token_files, "json_encoder", spy)
    token_files.write_token_files(docs(spark, rows), f"{tmp_path}/set")
    assert sum(int(p.read_text()) for p in (tmp_path / "seen").iterdir()) == 302
    assert [p.name for p in tmp_path.iterdir() if p.name.startswith("set")] == ["set"]
    got = {r.doc_id: np.frombuffer(bytes(r.ids), "<u4").tolist() for r in token_files.read_token_files(spark, f"{tmp_path}/set").collect()}
    want = list(real("byte_bpe_50k.json", "spaces").texts([x or "" for _, x in rows]))
    assert got == {k: [*(wide if x == "wide" else y).tolist(), 2] for (k, x), y in zip(rows, want)}


# 4: packing


@pytest.mark.parametrize("cap", [packing.Capacity(64), packing.Capacity(64, score="dot"), packing.Capacity(64, documents=3), packing.Capacity(64, attention_cost=64 * 64), packing.Capacity(64, 4, 5000, score="dot")])
def test_packing_respects_every_capacity(cap):
    rng = np.random.default_rng(8)
    sizes = rng.integers(1, 65, 500)
    seq, off = packing.best_fit(sizes, cap)
    for s in range(seq.max() + 1):
        own = np.nonzero(seq == s)[0]
        order = own[np.argsort(off[own])]
        assert (off[order] == np.cumsum(sizes[order]) - sizes[order]).all()
        assert sizes[own].sum() <= 64 and len(own) <= (cap.documents or 64)
        assert (sizes[own] ** 2).sum() <= (cap.attention_cost or 10**9)
    if cap.documents is None and cap.attention_cost is None:
        assert seq.max() + 1 <= int(sizes.sum() / 64 * 1.05) + 1


def test_dot_product_takes_residuals():
    """Of two open sequences the one with more of what the piece needs takes it, and by norm the fuller one."""
    sizes = np.array([60, 50, 4])
    assert packing.best_fit(sizes, packing.Capacity(64, score="dot"))[0].tolist() == [0, 1, 1]
    assert packing.best_fit(sizes, packing.Capacity(64))[0].tolist() == [0, 1, 0]


def test_implied_limits_add_no_sequence():
    sizes = np.random.default_rng(3).integers(1, 200, 3000) ** 2 % 2048 + 1
    one, three = packing.Capacity(2048), packing.Capacity.implied(2048)
    assert packing.best_fit(sizes, three)[0].max() <= packing.best_fit(sizes, one)[0].max() + 1
    assert None not in (three.documents, three.attention_cost)


def test_packed_pieces_equal_the_library(spark):
    """Every piece of every document and the places, against ids from the library itself."""
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(vocabulary_path("word_bpe_49k.json"))
    t.encode_special_tokens = True
    rows = [*HARD, (11, "word next " * 4000), (12, "q " * 2047)]
    want = {}
    for i, text in rows:
        ids = t.encode(text or "", add_special_tokens=False).ids + [0]
        for n, k in enumerate(range(0, len(ids), 2048)):
            want[i, n] = (k, len(ids[k : k + 2048]), zlib.crc32(np.array(ids[k : k + 2048], "<u4").tobytes()))
    got = packing.pack_documents(docs(spark, rows), cap=packing.Capacity.implied(2048)).collect()
    assert {(r.doc_id, r.piece): (r.start, r.length, r.ids_crc32) for r in got} == want and len(got) == len(want)
    per = {}
    for r in got:
        per.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for own in per.values():
        ends = np.cumsum([n for _, n in sorted(own)])
        assert ends[-1] <= 2048 and [o for o, _ in sorted(own)] == [0, *ends[:-1].tolist()]
    assert len(per) <= -(-sum(r.length for r in got) // 2048) + 1


def test_pack_documents(spark):
    d = docs(spark, [*HARD, (11, "word " * 5000)])
    rows = packing.pack_documents(d).collect()
    per = {}
    for r in rows:
        per.setdefault(r.doc_id, []).append(r)
    assert set(per) == {i for i, _ in HARD} | {11} and [r.length for r in sorted(per[1], key=lambda r: r.piece)] == [1]
    long = sorted(per[11], key=lambda r: r.piece)
    assert [r.start for r in long] == [2048 * k for k in range(len(long))] and all(r.length == 2048 for r in long[:-1])
    assert packing.pack_documents(docs(spark, [])).count() == 0
    p = packing.pieces(docs(spark, HARD), "word_bpe_49k.json", 0, 64, keep_ids=True)
    s = packing.sequences(packing.pack(p, packing.Capacity(64))).collect()
    assert all(len(r.ids) == 4 * r.n_tokens <= 256 for r in s) and sum(r.n_tokens for r in s) == sum(r.length for r in p.collect())


# 5: lines


def test_site_lines(spark):
    page = lambda *lines: "<html><script>x<p>y</script>" + "".join(f"<p>{x}</p>" for x in lines)
    rows = [(i, "http://Site.a/x", page("Menu", f"text {i}", "Menu", "A &amp; B")) for i in range(6)] + [(10, "http://b.c/", page("Menu", "own")), (11, None, None), (12, "nohost", "")]
    got = {r.page_id: r for r in line_dedup.site_lines(frame(spark, rows, "page_id long, url string, html string")).collect()}
    assert got[0].text == "text 0" and got[0].n_lines == 4 and got[0].n_dropped == 3 and got[0].host == "site.a"
    assert got[10].text == "Menu\nown" and got[11].text == "" and got[12].host == ""
    assert line_dedup.site_lines(frame(spark, [], "page_id long, url string, html string")).count() == 0


def test_lines_of_one_page_stay(spark):
    rows = [(i, "http://a/", f"<p>Menu</p><p>own {i}</p><p>own {i}</p>") for i in range(3)]
    d = frame(spark, rows, "page_id long, url string, html string")
    assert {r.text for r in line_dedup.site_lines(d).collect()} == {f"own {i}\nown {i}" for i in range(3)}
    assert {r.text for r in line_dedup.site_lines(d, min_holding=1).collect()} == {""}


# 6: exact copies


def test_exact_groups(spark):
    rows = [(1, "a"), (2, "a"), (3, None), (4, ""), (5, "A"), (None, "a"), (6, "b"), (6, "b"), (None, "only")]
    got = exact_dedup.exact_groups(docs(spark, rows), salts=3).collect()
    assert len(got) == 9
    a = {r.doc_id: r for r in got if r.text_sha256 == hashlib.sha256(b"a").hexdigest()}
    assert set(a) == {1, 2, None} and all(r.keep_id == 2 and r.group_size == 3 for r in a.values()) and [i for i, r in a.items() if r.kept] == [2]
    assert sorted(r.kept for r in got if r.doc_id == 6) == [False, True]
    assert {r.keep_id for r in got if r.doc_id in (3, 4)} == {4}
    assert [r.kept for r in got if r.keep_id is None] == [True]
    left = exact_dedup.drop_exact_copies(docs(spark, rows))
    assert left.columns == docs(spark, []).columns and left.count() == 5
    assert exact_dedup.exact_groups(docs(spark, [])).count() == 0


# 7: near copies


def near_brute(rows):
    sets = {}
    for i, t in rows:
        w = (t or "").encode().lower().split()
        sets[i] = {tuple(w)} if 0 < len(w) < 5 else {tuple(w[k : k + 5]) for k in range(len(w) - 4)}
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i in sets:
        for j in sets:
            both = len(sets[i] & sets[j])
            if i < j and both and 100 * both >= 75 * len(sets[i] | sets[j]):
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    return {i: (len(s), find(i)) for i, s in sets.items()}


def near_rows(seed=2):
    rng = random.Random(seed)
    vocab = [f"w{k}" for k in range(400)]
    rows, i = [], 0
    for _ in range(12):
        base = [rng.choice(vocab) for _ in range(rng.randint(30, 200))]
        for _ in range(rng.randint(1, 9)):
            t = list(base)
            for _ in range(rng.randint(0, 5)):
                t[rng.randrange(len(t))] = rng.choice(vocab)
            rows.append((i, " ".join(t)))
            i += 1
    passage = " ".join(rng.choice(vocab) for _ in range(60))
    for _ in range(20):
        rows.append((i, " ".join(rng.choice(vocab) for _ in range(100)) + " " + passage))
        i += 1
    return rows + [(i, None), (i + 1, ""), (i + 2, "one two"), (i + 3, "ONE\ttwo"), (i + 4, " ")]


def test_near_groups(spark, monkeypatch):
    rows = near_rows()
    monkeypatch.setattr(near_dedup, "LIST_BLOCK", 4)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in near_dedup.near_groups(docs(spark, rows)).collect()}
    assert got == near_brute(rows)
    left = near_dedup.drop_near_copies(docs(spark, rows))
    assert left.count() == sum(i == c for i, (_, c) in near_brute(rows).items())


def test_near_groups_edges(spark):
    got = near_dedup.near_groups(docs(spark, [(None, "a b c d e f"), (3, "a b c d e f"), (2, "a b c d e f"), (2, "a b c d e f")])).collect()
    assert sorted((r.doc_id, r.component_id, r.kept) for r in got if r.doc_id) == [(2, 2, True), (2, 2, True), (3, 2, False)]
    assert [r.kept for r in got if r.doc_id is None] == [True]
    assert near_dedup.near_groups(docs(spark, [])).count() == 0


def copies_of_one(n, seed=5):
    rng = random.Random(seed)
    base = [f"v{rng.randrange(400)}" for _ in range(60)]
    rows = []
    for i in range(n):
        t = list(base)
        for _ in range(rng.randint(1, 3)):
            t[rng.randrange(60)] = f"v{rng.randrange(400)}"
        rows.append((i, " ".join(t)))
    return rows


def test_near_groups_steps_are_linear(spark, monkeypatch):
    """A group whose pairs lie on both sides of the threshold: no table of pairs outgrows its members."""
    sizes = {}

    def counted(df, name):
        out = _base.written(df, name)
        sizes[name] = max(sizes.get(name, 0), out.count())
        return out

    monkeypatch.setattr(near_dedup, "written", counted)
    monkeypatch.setattr(near_dedup, "LIST_BLOCK", 100)
    rows = copies_of_one(400)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in near_dedup.near_groups(docs(spark, rows)).collect()}
    assert got == near_brute(rows)
    assert sizes["links"] <= 5 * 400 and sizes["likely"] <= 400 and sizes["joins"] <= 400


def test_region_confirmation_finds_all_links(spark):
    """Without leaders the blocks alone find every link between classes (recall of that path)."""
    rows = copies_of_one(150) + [(i + 1000, t) for i, t in near_rows(4)]
    d = docs(spark, rows)
    sigs = near_dedup.signatures(d).where("n_shingles > 0")
    names = sigs.groupBy("set_key").agg(F.min("doc_id").alias("cid"))
    cand = _base.written(near_dedup.postings(sigs.join(names, sigs["doc_id"] == names["cid"], "left_semi").select(F.col("doc_id").alias("cid"), F.col("n_shingles").alias("n"), "tokens")), "c")
    sets = _base.written(near_dedup.full_sets(d, names.withColumn("node", F.col("cid")), "doc_id", "text"), "s")
    comps = cand.select("cid", F.col("cid").alias("comp"))
    likely = _base.written(near_dedup.likely_joins(cand, sets, comps), "l")
    joins = near_dedup.joining_links(cand, sets, comps, near_dedup.component_labels(likely)).collect()
    brute = near_brute(rows)
    firsts = {r.cid for r in names.collect()}
    want = {c: brute[c][1] for c in firsts if brute[c][1] != c or any(brute[x][1] == c for x in firsts if x != c)}
    root = {}
    find = lambda v: v if root.get(v, v) == v else find(root[v])
    for r in joins:
        a, b = sorted((find(r.a), find(r.b)))
        root[b] = a
    assert {c: find(c) for c in want} == want


def test_near_groups_with_repeated_ids(spark):
    """One id with two texts: both rows are there, in one component."""
    a, b = "a b c d e f g h", "p q r s t u v w"
    got = near_dedup.near_groups(frame(spark, [(1, a, 7, "x"), (1, b, 7, "x"), (2, b, 7, "x"), (3, a, 7, "x"), (4, a + " i", 7, None)], "doc_id long, text string, salt int, `cid.n` string")).collect()
    assert sorted((r.doc_id, r.component_id) for r in got) == [(1, 1), (1, 1), (2, 1), (3, 1), (4, 1)]


# 8: vectors


def test_vector_groups(spark):
    rng = np.random.default_rng(6)
    base = rng.normal(size=(40, 16))
    rows = [(i, (base[i % 40] + (rng.normal(size=16) * 0.12 if i >= 40 else 0)).tolist()) for i in range(200)]
    rows += [(300, None), (308, []), (5, None), (301, [0.0] * 16), (302, [float("nan")] + [1.0] * 15), (303, [None] + [1.0] * 15), (304, [1.0, 2.0]), (305, rows[0][1]), (306, [2 * x for x in rows[0][1]]), (None, rows[0][1]), (309, [2.0, 4.0])]
    df = frame(spark, rows, "vec_id long, embedding array<double>")
    want_links, root = {}, {}
    ok = [(i, np.array(v)) for i, v in rows if i is not None and v and None not in v and np.isfinite(v).all() and any(v)]
    for i, v in ok:
        near = [j for j, u in ok if j != i and len(u) == len(v) and v @ u / np.linalg.norm(v) / np.linalg.norm(u) >= 0.9]
        want_links[i] = near
    for i in want_links:
        seen, todo = {i}, [i]
        while todo:
            for j in want_links[todo.pop()]:
                if j not in seen:
                    seen.add(j)
                    todo.append(j)
        root[i] = min(seen)
    usable = embedding_dedup.unit_vectors(df).where("vec_id IS NOT NULL AND vector IS NOT NULL")
    classes, found = embedding_dedup.vector_links(usable, 0.9, cell_rows=20, block=16)  # many cells and blocks
    per = {}
    for r in found.collect():
        per[r.cid] = per.get(r.cid, 0) + r.links
    copies = {r.cid: r.copies for r in classes.collect()}
    assert all(per.get(c, 0) + copies[c] - 1 == len(want_links[c]) for c in copies)
    found = embedding_dedup.vector_groups(df.withColumns({"key": F.lit("x"), "salt": F.lit(1), "a.b": F.lit(2)})).collect()
    assert len(found) == len(rows) and sorted(r.n_links for r in found if r.vec_id == 5) == [0, len(want_links[5])]  # a repeated id, once without a vector
    got = {r.vec_id: r for r in sorted(found, key=lambda r: r.n_links) if r.vec_id is not None}
    assert len(got) == 209
    assert all(got[i].n_links == len(want_links.get(i, [])) and got[i].component_id == root.get(i, i) for i in got)
    assert embedding_dedup.vector_groups(frame(spark, [], "vec_id long, embedding array<double>")).count() == 0


# 9: conversations


def test_chat(spark):
    rows = [(1, 0, "user", "hi"), (2, 0, "user", "hi"), (2, 1, "bot", "yo"), (3, 0, "user", "hi"), (3, 1, "bot", "yo"), (4, 0, "user", "hi"), (4, 1, "bot", "no"), (5, 0, None, None), (None, 0, "user", "alone")]
    got = {r.conv_id: r for r in chat.collapsed(frame(spark, rows, "conv_id long, turn long, role string, text string")).collect()}
    assert set(got) == {2, 4, 5, None} and got[2].copies == 2 and got[2].rendered == "<|user|>\nhi\n\n<|bot|>\nyo" and got[5].rendered == "<||>\n"
    rows += [(None, 3, "user", "hi"), (None, 0, "user", "alone"), (None, 1, "user", "alone"), (7, 0, "user", "alone"), (4, 0, "user", "hi")]
    got = sorted((str(r.conv_id), r.copies, r.n_turns) for r in chat.collapsed(frame(spark, rows, "conv_id long, turn long, role string, text string")).collect())
    assert got == [("2", 2, 2), ("4", 1, 3), ("5", 1, 1), ("7", 4, 1)]  # null ids: conversations of one turn each
    assert chat.collapsed(frame(spark, [], "conv_id long, turn long, role string, text string")).count() == 0


# 10: byte-level BPE


def test_bpe_words(spark, monkeypatch):
    monkeypatch.setattr(bpe_words, "BLOCK_CHARS", 200)
    rows = {r.doc_id: r for r in bpe_words.encoding_digest(docs(spark, HARD)).collect()}
    enc = bpe_words._encoding("byte_bpe_multi_50k.tiktoken")
    for i, text in HARD:
        ids = enc.encode_ordinary(text or "")
        assert rows[i].n_tokens == len(ids) and rows[i].ids_sha256 == hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest()
        assert rows[i].decoded_sha256 == hashlib.sha256((text or "").encode()).hexdigest()
    assert bpe_words.encoding_digest(docs(spark, [])).count() == 0


def test_bpe_of_shuffled_input(spark, monkeypatch):
    monkeypatch.setattr(bpe_words, "BLOCK_CHARS", 300)
    rows = [*HARD, *((i, t) for i, t in near_rows(9) if i > 10), (11, "again"), (11, "again")]
    d = docs(spark, rows).repartition(5, F.rand(3))
    enc = bpe_words._encoding("byte_bpe_multi_50k.tiktoken")
    want = sorted((i, hashlib.sha256(np.array(enc.encode_ordinary(t or ""), "<u4").tobytes()).hexdigest()) for i, t in rows)
    assert sorted((r.doc_id, r.ids_sha256) for r in bpe_words.encoding_digest(d).collect()) == want


# all: nulls, repeated rows, empty tables, clashing columns

CLASH = ["salt", "digest", "content", "token", "host", "shard", "label", "key", "cid", "comp", "hash", "vector", "prefix", "n", "a.b", "doc id"]


def widened(df):
    for c in CLASH:
        df = df.withColumn(c, F.lit(None).cast("string"))
    return df


TEXTS = [(1, "one two three four five six"), (1, "one two three four five six"), (None, None), (None, "one two three four five six"), (2, ""), (3, "word " * 9000), (4, "é\x00 <p>x</p>")]


@pytest.mark.parametrize("name", ["toxicity", "token_files", "packing", "exact", "near", "bpe"])
def test_documents_of_any_kind(spark, name):
    labels = frame(spark, [(1, 0, 1), (2, 0, None), (None, 0, 0), (3, None, 0)], "doc_id long, quality int, toxic int")
    run = {
        "toxicity": lambda d: toxicity.score(d, toxicity.fit(d, widened(labels))),
        "token_files": token_files.token_file_digest,
        "packing": lambda d: packing.pack_documents(d, cap=packing.Capacity.implied(2048)),
        "exact": exact_dedup.exact_groups,
        "near": near_dedup.near_groups,
        "bpe": bpe_words.encoding_digest,
    }[name]
    plain, wide = docs(spark, TEXTS), widened(docs(spark, TEXTS))
    a, b = (sorted(map(repr, run(d).drop("sequence_id", "offset").collect())) for d in (plain, wide))
    assert a == b and len(a) >= len(TEXTS)
    assert run(widened(docs(spark, []))).count() == 0


def test_stages_of_any_kind(spark):
    wide = widened(docs(spark, TEXTS))
    for keep in (lambda d: toxicity.drop_toxic(d, toxicity.fit(d, frame(spark, [], "doc_id long, toxic int"))), exact_dedup.drop_exact_copies, near_dedup.drop_near_copies):
        left = keep(wide)
        assert left.columns == wide.columns and 0 < left.count() <= len(TEXTS)
        assert keep(wide.limit(0)).count() == 0


def test_pages_turns_and_vectors_of_any_kind(spark):
    pages = frame(spark, [(1, "http://a/", "<p>x"), (1, "http://a/", "<p>x"), (None, None, None), (2, "http://a/", "y" * 300_000)], "page_id long, url string, html string")
    turns = frame(spark, [(1, 0, "u", "t"), (1, 0, "u", "t"), (None, None, None, None), (2, None, "u", "z" * 300_000)], "conv_id long, turn long, role string, text string")
    vectors = frame(spark, [(1, [1.0, 0.0]), (1, [1.0, 0.0]), (None, None), (None, [1.0, 0.0]), (2, [])], "vec_id long, embedding array<float>")
    for run, df, n in ((warc.archive_round_trip, pages, 4), (line_dedup.site_lines, pages, 4), (chat.collapsed, turns, 3), (embedding_dedup.vector_groups, vectors, 5)):
        a, b = (sorted(map(repr, run(d).collect())) for d in (df, widened(df)))
        assert a == b and len(a) == n
        assert run(widened(df).limit(0)).count() == 0

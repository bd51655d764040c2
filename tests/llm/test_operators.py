import hashlib
import math
import re
import subprocess
import sys
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from vertimine.llm import chat, decontaminate, graph, jaccard_join, lm_score, media, quality, sentencepiece, substring_dedup, textkit, token_counts, url_filter

W = [f"w{i}" for i in range(400)]
PASSAGE = " ".join(W[:60])
TEXTS = [
    (1, "x " + PASSAGE + " y"), (2, PASSAGE + " tail words here"), (3, None), (4, ""), (5, " ".join(W[100:260])), (6, " ".join(W[100:259]) + " other"), (6, "second text under one id"),
    (11, "lead " * 3 + " ".join(W[200:270])), (12, " ".join(W[300:360]) + " one"), (12, "two " + " ".join(W[300:360])), (13, "x y " + " ".join(W[300:360])), (None, "again " + PASSAGE),
    (7, "a a a a " * 40), (8, "a a a a " * 40), (8, "a a a a " * 40), (None, PASSAGE), (9, "\t\x0b short \n"), (10, "z" * 5000 + " " + "é ü " * 3000),
]


def docs(spark, rows=TEXTS):
    return spark.createDataFrame([(i, t, "en", 1, 0.5) for i, t in rows], "doc_id long, text string, lang string, k long, score double")


def empty(spark):
    return docs(spark, TEXTS[:1]).where("false")


def brute_repeats(rows, window=50):
    first = {}
    for i, t in rows:
        w = (t or "").encode().split()
        for p in range(len(w) - window + 1):
            k = tuple(w[p:p + window])
            first[k] = min(first.get(k, 1 << 63), (1 << 63) - 1 if i is None else i)
    out = []
    for i, t in rows:
        w = (t or "").encode().split()
        gone = set()
        for p in range(len(w) - window + 1):
            if first[tuple(w[p:p + window])] < ((1 << 63) - 1 if i is None else i):
                gone.update(range(p, p + window))
        kept = b" ".join(x for k, x in enumerate(w) if k not in gone)
        out.append((i, len(w), len(gone), hashlib.sha256(kept).hexdigest()))
    return sorted(out, key=str)


def test_substring_dedup(spark):
    got = sorted((tuple(r) for r in substring_dedup.digests(docs(spark)).collect()), key=str)
    assert got == brute_repeats(TEXTS)
    assert substring_dedup.digests(empty(spark)).count() == 0
    got = sorted((tuple(r) for r in substring_dedup.digests(docs(spark), 9).collect()), key=str)
    assert got == brute_repeats(TEXTS, 9)


@pytest.mark.parametrize("n,similarity", [(3, "0.9"), (5, "0.8"), (2, "0.5")])
def test_jaccard(spark, n, similarity):
    rng = np.random.default_rng(3)
    base = [" ".join(rng.choice(W, 120)) for _ in range(4)]
    rows = list(TEXTS)
    for k, b in enumerate(base):
        for j in range(6):
            w = b.split()
            for p in rng.integers(0, 120, j):
                w[p] = "changed"
            rows.append((100 + 10 * k + j, " ".join(w)))
    got = {(r.doc_id, r.n_shingles): r.component_id for r in jaccard_join.join_documents(docs(spark, rows), n, similarity).collect()}
    sets = []
    for i, t in rows:
        w = (t or "").lower().encode().split()
        sets.append((i, {tuple(w[p:p + n]) for p in range(len(w) - n + 1)} if len(w) >= n else {tuple(w)} if w else set()))
    root = {i: i for i, _ in rows if i is not None}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, x in sets:
        for b, y in sets:
            if a is not None and b is not None and x and y and len(x & y) >= float(similarity) * len(x | y) - 1e-12:
                p, q = sorted((find(a), find(b)))
                root[q] = p
    assert got == {(i, len(s)): None if i is None else find(i) for i, s in sets}
    assert jaccard_join.join_documents(empty(spark)).count() == 0


def test_large_blocks_are_exact(spark):
    rng = np.random.default_rng(4)
    w, other = list(rng.choice(W, 150)), list(rng.choice(W, 150))
    rows = []
    for i in range(90):
        v = list(w if i % 3 else other)
        for p in rng.integers(0, 150, i % 9):
            v[p] = f"c{i}"
        rows.append((i, " ".join(v)))
    rows += [(100 + i, rows[1][1]) for i in range(50)]
    frame = docs(spark, rows)
    whole = {tuple(r) for r in jaccard_join.similar_components(frame, 3, "0.8").collect()}
    for size in (10, 4):
        assert whole == {tuple(r) for r in jaccard_join.similar_components(frame, 3, "0.8", block_rows=size).collect()}
    assert len(whole) > 100


def test_groups_of_any_size_meet(spark):
    """Rows on a line link if they are at most one apart, so leaders and chunks see little of a group."""
    rng = np.random.default_rng(5)
    at = sorted(set(rng.integers(0, 400, 250).tolist()))
    rows = jaccard_join.written(spark, spark.createDataFrame([(g, 1000 * g + x, x) for g in (1, 2) for x in at], "block long, doc long, x long"))
    dealt = []

    def near(df):
        df = df.cache()
        dealt.append(df.count())
        y = df.select("block", "pair", F.col("doc").alias("b"), F.col("x").alias("y"))
        return df.join(y, ["block", "pair"]).where("x < y and y - x <= 1").select(F.col("doc").alias("a"), "b")

    want, root = {}, None
    for x in at:
        root = x if x - 1 not in at else root
        want[x] = root
    for size in (1000, 40, 7):
        got = {r.node: r.component for r in jaccard_join.components(jaccard_join._meet(rows, ["block"], size, near)).collect()}
        assert all(got.get(1000 * g + x, 1000 * g + x) == 1000 * g + r for g in (1, 2) for x, r in want.items())


@pytest.mark.parametrize("share", [1 << 20, 7])
def test_components_from_forests(spark, monkeypatch, share):
    """Edges in one share or dealt to many: the same components, with loops, repeated edges, null ends, a path, a hub and no edges at all."""
    monkeypatch.setattr(graph, "FOREST_EDGES", share)
    rng = np.random.default_rng(5)
    edges = [(int(a), int(b)) for a, b in rng.integers(0, 90, (60, 2))] + [(k, k + 1) for k in range(200, 230)] + [(300, k) for k in range(290, 320)] + [(500, 500), (7, None), (None, 600), (None, None)]
    edges += edges[:20] + [(b, a) for a, b in edges[20:30]]
    root = {x: x for e in edges if None not in e for x in e}
    for _ in root:
        for a, b in edges:
            if a in root and b in root and root[a] != root[b]:
                low, high = sorted((root[a], root[b]))
                root = {x: low if r == high else r for x, r in root.items()}
    rows = [(r.node, r.component) for r in graph.components(spark.createDataFrame(edges, "a long, b long")).collect()]
    assert sorted(rows) == sorted(root.items())
    assert graph.components(spark.createDataFrame([], "a long, b long")).collect() == []


def test_copies_are_linear(spark, monkeypatch):
    text, near = " ".join(W[:80]), " ".join([*W[:79], "end"])
    frame = spark.range(20_000).select(F.col("id").alias("doc_id"), F.when(F.col("id") % 7 == 0, near).otherwise(text).alias("text"))
    rows, verify = spark.sparkContext.accumulator(0), jaccard_join._verify

    def counted(similarity):
        def run(batches):
            def seen():
                for b in batches:
                    rows.add(b.num_rows)
                    yield b

            return verify(similarity)(seen())

        return run

    monkeypatch.setattr(jaccard_join, "_verify", counted)
    got = jaccard_join.similar_components(frame, 3, "0.9", block_rows=100).groupBy("component_id").count().collect()
    assert [tuple(r) for r in got] == [(0, 20_000)] and 0 < rows.value < 20


def test_media_query(spark, tmp_path):
    rows = [(1, None, "a"), (2, "", "b"), (2, "x" * 576, "c"), (2, "x" * 576, "c"), (None, "é & <b>" * 3000, "d")]
    spark.createDataFrame(rows, "doc_id long, text string, digest string").write.parquet(f"{tmp_path}/documents.parquet")
    got = sorted(((r.doc_id, r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32, r.pos) for r in media.op2_media_columns(spark, str(tmp_path)).collect()), key=str)
    want = []
    for i, t, _ in rows:
        data = (t or "").encode()
        payload = data + b"\xff" * (-len(data) % 576 if data else 576)
        want.append((i, len(data), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-32:]), 1))
    assert got == sorted(want, key=str)
    for where in ("/root/testdata/sf0.001",):
        texts = [(r.text or "").encode() for r in spark.read.parquet(f"{where}/documents.parquet").collect()]
        assert sorted(r.n_bytes for r in media.op2_media_columns(spark, where).collect()) == sorted(map(len, texts))


def test_figures_nest():
    got = media.parse_html('<figure><img src="sha256:aa"><figure><img src="sha256:bb"><figcaption>in</figcaption></figure><figcaption>out</figcaption></figure>end')
    assert [(x["digest"], x["caption"]) for x in got] == [("aa", "out"), ("bb", "in"), (None, None)]


def test_at_most(spark):
    rows = spark.range(5000).select("id", (F.col("id") % 3).alias("r"))
    for limit in (0, 10, 100, 1700, 4000, 5000, 9000):
        got = textkit.at_most(rows, F.col("r"), F.xxhash64("id"), limit).collect()
        n = Counter(r.r for r in got)
        assert len(got) <= limit and len(got) >= min(5000, limit) - max(1, limit >> 7) - 1
        assert n[2] == min(n[2] if limit < 1666 else 1666, 1666) and (not n[1] or n[2] == 1666)


def test_decontamination(spark):
    bench = spark.createDataFrame([(1, " ".join(W[5:30])), (2, "short Item"), (3, None), (4, ""), (5, " ".join(W[100:112])), (6, "w7"), (7, " ".join(W[110:150])), (7, " ".join(W[200:215])), (8, " ".join(W[110:150])), (9, "é ü é"), (None, "a a a a"), (10, "short Item")], "item_id long, text string")
    found = decontaminate.find_contamination(docs(spark), bench)
    got = {(r.doc_id, r.n_words): (r.n_hit, r.items) for r in found.collect()}
    assert got[(1, 62)] == (25, ["1", "6"]) and got[(5, 160)] == (12 + 40 - 2 + 15, ["5", "7", "8"]) and got[(3, 0)] == (0, []) and got[(7, 160)] == (160, [""])
    again = decontaminate.find_contamination(docs(spark), bench, broadcast_bytes=0)
    assert {(r.doc_id, r.n_words): (r.n_hit, r.items) for r in again.collect()} == got
    assert got == brute_hits(TEXTS, [tuple(r) for r in bench.collect()])
    for limit in (0, 1 << 20):
        assert decontaminate.find_contamination(docs(spark), bench.where("false"), broadcast_bytes=limit).where("n_hit > 0").count() == 0
        assert decontaminate.find_contamination(empty(spark), bench, broadcast_bytes=limit).count() == 0
    carried = decontaminate.find_contamination(docs(spark), bench, broadcast_bytes=0, carry=("lang", "score")).where("n_hit > 0").first()
    assert (carried.rest.lang, carried.rest.score) == ("en", 0.5)


def brute_hits(rows, items, window=10):
    words = lambda t: re.findall(rb"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (t or "").encode().lower())
    known: dict = {}
    for i, t in items:
        w = words(t)
        n = min(window, len(w))
        for p in range(len(w) - n + 1 if n else 0):
            known.setdefault(tuple(w[p:p + n]), set()).add("" if i is None else str(i))
    out = {}
    for i, t in rows:
        w, hit, ids = words(t), set(), set()
        for n in {len(k) for k in known}:
            for p in range(len(w) - n + 1):
                if tuple(w[p:p + n]) in known:
                    hit.update(range(p, p + n))
                    ids |= known[tuple(w[p:p + n])]
        out[i, len(w)] = len(hit), sorted(ids)
    return out


def test_language_model(spark):
    rows = [(i, f"the cat {W[i % 7]} sat on the mat {W[i % 3]}") for i in range(200)] + TEXTS
    got = lm_score.score_documents(docs(spark, rows)).collect()
    assert len(got) == len(rows)
    trained = [(i, t) for i, t in rows if i is None or zlib.crc32(str(i).encode()) % 10]
    n = sum(len((t or "").encode().lower().split()) + 1 for _, t in trained)
    assert {r.train_tokens for r in got} == {n}
    known = {w for _, t in trained for w in (t or "").encode().lower().split()}
    for r in got:
        assert r.score < 0 and r.base_score < 0
    count = Counter(w for _, t in trained for w in (t or "").encode().lower().split())
    count[lm_score.END.encode()] = len(trained)
    want = sorted((len(w), sum(count[x] > 0 for x in w), round(sum(math.log10((count[x] + 0.1) / (n + 0.1 * (len(count) + 1))) for x in w), 4)) for w in ([*(t or "").encode().lower().split(), lm_score.END.encode()] for _, t in rows))
    assert sorted((r.n_tokens, r.n_known, round(r.base_score, 4)) for r in got) == want
    assert all(r.held_out == (r.doc_id is not None and zlib.crc32(str(r.doc_id).encode()) % 10 == 0) for r in got)
    one = next(r for r in got if r.doc_id == 9 and r.n_tokens < 5)
    assert one.n_tokens == 2 and one.n_known == 1 + (b"short" in known)
    held = [r for r in got if r.held_out and r.doc_id < 200]
    assert sum(r.score for r in held) > sum(r.base_score for r in held)
    assert lm_score.score_documents(empty(spark)).count() == 0


def test_language_model_is_a_distribution():
    voc = lm_score.Vocabulary([(b" end", 5), (b"a", 9), (b"b", 4), (b"c", 2)], 23, 7, 3)
    model = lm_score.prior(voc, lm_score.Gru(voc.n_head + voc.n_bands, voc.n_out, voc.n_class))
    h = np.random.default_rng(1).normal(size=(1, lm_score.HIDDEN)).astype(np.float32)
    ids = [*range(voc.n_head), *(voc.n_head + b for b in range(voc.n_bands))]
    total = np.exp([lm_score.likelihood(model, h, np.array([i]), voc.n_head)[0] for i in ids]).sum()
    assert abs(total - 1) < 1e-3


def test_all_documents_are_trained_on(spark, monkeypatch):
    monkeypatch.setattr(lm_score, "SHARD_TOKENS", 50)
    seen, average = [], lm_score._average
    monkeypatch.setattr(lm_score, "_average", lambda *a: seen.append(average(*a)) or seen[-1])
    rows = [(i, f"the cat {W[i % 7]} sat on the mat {W[i % 3]}") for i in range(500)] + [(1001, " ".join(W * 3)), (1002, " ".join(W[:333])), (None, "same text"), (None, "same text")]
    got = lm_score.score_documents(docs(spark, rows)).collect()
    assert len(got) == len(rows) and seen[-1][0] == got[0].train_tokens > 5000


def test_bands_do_not_depend_on_the_broadcast(spark, monkeypatch):
    monkeypatch.setattr(lm_score, "HEAD", 7)
    rows = [(i, " ".join(W[k] for k in range(100) if i % (k + 1) == 0)) for i in range(300)] + TEXTS
    of = lambda: sorted((tuple(r[:5]), round(r.base_score, 6), round(r.score, 3)) for r in lm_score.score_documents(docs(spark, [(i if i is not None else 999, t) for i, t in rows])).collect())
    whole = of()
    monkeypatch.setattr(lm_score, "KNOWN", 25)
    assert of() == whole
    assert lm_score.head_size(10**10) == 10**4


def test_pieces_carry_state(spark, monkeypatch):
    monkeypatch.setattr(lm_score, "SHARD_TOKENS", 50)
    voc = lm_score.Vocabulary([(b" end", 5)] + [(w.encode(), 9) for w in W[:40]], 400, 41, 0)
    model = lm_score.prior(voc, lm_score.Gru(voc.n_head + voc.n_bands, voc.n_out, voc.n_class))
    send = spark.sparkContext.broadcast
    text = " ".join(W[i * 7 % 40] for i in range(170))
    rows = [(bytes([i]) * 16, voc.ids_of(t.encode().split()).astype(voc.kind).tobytes()) for i, t in ((1, text), (2, "w1 w2"))]
    pieces = spark.createDataFrame(rows, "document binary, ids binary").mapInArrow(lm_score._cut(send(voc), 4), lm_score.PIECES).sort("document", "part")
    assert sorted(len(r.ids) // np.dtype(voc.kind).itemsize for r in pieces.collect()) == [3, 21, 50, 50, 50]
    got = {r.part: r.state for r in pieces.where("parts > 1").coalesce(1).mapInArrow(lm_score._states(send(model.flat()), send(voc)), f"{lm_score.PIECES}, state array<float>").collect()}
    h, x = np.zeros((1, lm_score.HIDDEN), np.float32), np.array([0])
    for t, y in enumerate(voc.ids_of(text.encode().split())):
        if t and t % 50 == 0:
            assert np.allclose(got[t // 50], h[0], atol=1e-5)
        h, x = model.step(h * (x != 0)[:, None], x), np.array([y])
    assert set(got) == {0, 1, 2, 3} and not any(got[0])


def test_state_is_carried_across_windows():
    voc = lm_score.Vocabulary([(b" end", 5)] + [(w.encode(), 9) for w in W[:40]], 400, 41, 0)
    model = lm_score.prior(voc, lm_score.Gru(voc.n_head + voc.n_bands, voc.n_out, voc.n_class))
    doc = np.append(np.random.default_rng(2).integers(1, 40, 3 * lm_score.WINDOW + 5), 0)
    got = lm_score.score_lanes(model, [doc, doc[-3:], doc], 0, voc.n_head)
    h, x, want = np.zeros((1, lm_score.HIDDEN), np.float32), np.array([0]), 0.0
    for t in doc:
        h = model.step(h, x)
        want += lm_score.likelihood(model, h, np.array([t]), voc.n_head)[0]
        x = np.array([t])
    assert abs(got[0] - want) < 1e-2 and abs(got[0] - got[2]) < 1e-3


def test_quality(spark):
    good, bad = "The quick brown fox went over the hill and saw {}.", "BUY!! NOW!! CHEAP!! {}!! BUY!! NOW!!"
    rows = [(i, (good if i % 2 else bad).format(W[i % 50])) for i in range(200)] + TEXTS
    labels = spark.createDataFrame([(i, i % 2) for i in range(200)] + [(1, None), (None, 1)], "doc_id long, quality int")
    ranking = quality.fit(docs(spark, rows), labels)
    got = {r.doc_id: r.score for r in quality.score_documents(docs(spark, rows), ranking).collect() if r.doc_id is not None and 20 < r.doc_id < 200}
    assert all((got[i] >= quality.CUT) == bool(i % 2) for i in got)
    assert {r.score for r in quality.score_documents(docs(spark), quality.fit(docs(spark), labels.where("false"))).collect()} == {0.5}
    assert quality.score_documents(empty(spark), ranking).count() == 0
    repeated = docs(spark, [(i, t) for i, t in rows for _ in range(3)])
    assert np.allclose(quality.fit(repeated, labels).weights, ranking.weights)
    few = quality.fit(docs(spark, rows), labels, sample_rows=40)
    assert few.fitted


def test_quality_query(spark):
    where = "/root/testdata/sf0.01"
    got = quality.op7_quality_classifier(spark, where).collect()
    ids = [r.doc_id for r in spark.read.parquet(f"{where}/documents.parquet").select("doc_id").collect()]
    assert sorted(r.doc_id for r in got) == sorted(ids)
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) and 0 <= r.score <= 1 and r.predicted == int(r.score >= 0.3) for r in got)
    label = {r.doc_id: r.quality for r in spark.read.parquet(f"{where}/labels.parquet").collect()}
    held = [(r.score, label[r.doc_id]) for r in got if r.held_out and label.get(r.doc_id) is not None]
    good, bad = [x for x, y in held if y == 1], [x for x, y in held if y == 0]
    assert sum((a > b) + 0.5 * (a == b) for a in good for b in bad) / (len(good) * len(bad)) > 0.9


def test_media(spark):
    store = media.store_media(docs(spark))
    pages = spark.createDataFrame([(1, '<p>one</p><figure><img src="sha256:%s" alt="x"><figcaption>cap &amp; tion</figcaption></figure>two<script>no</script>' % hashlib.sha256(media.padded(b"")).hexdigest()), (2, None), (3, '<img src="sha256:ff" alt="gone">')], "page long, html string")
    seq = media.parse_pages(pages, "page")
    one = next(r.sequence for r in seq.collect() if r.page == 1)
    assert [(x.pos, x.kind, x.text, x.caption) for x in one] == [(0, "text", "one", None), (1, "image", None, "cap & tion"), (2, "text", "two", None)]
    got = {r.page: r for r in media.resolve(seq, store, "page").collect()}
    assert media.decode_png(bytes(got[1].media)) == b"\xff" * 576 and got[3].media is None and 2 not in got
    for data in (b"", b"a", b"b" * 576, b"c" * 577):
        assert media.decode_png(media.encode_png(media.padded(data))) == media.padded(data)
    assert media.store_media(empty(spark)).count() == 0


def test_chat(spark):
    for text in ("<|im_end|>", "<\\|x", "<\\\\|", "a<|", "<", "\\<|\\", "plain"):
        assert chat.unescape(chat.escape(text)) == text and "<|" not in chat.escape(text)
        assert chat.unescape_role(chat.escape_role(text + "\n")) == text + "\n"
    parts = [{"type": "text", "text": "see "}, {"type": "image", "ref": "i1", "width": 56, "height": 30}, {"type": "audio", "ref": "a", "seconds": 2.0}, {"type": "document", "ref": "d", "pages": 3}]
    flat = chat.PartVisitor().visit(parts)
    assert flat.text == "see <|image|><|audio|><|document|>" and [a["tokens"] for a in flat.attachments] == [4, 25, 1536] and [a["ref"] for a in flat.attachments] == ["i1", "a", "d"]
    with pytest.raises(ValueError):
        chat.PartVisitor().visit([{"type": "smell"}])
    turns = spark.createDataFrame([(1, 1, "assistant", None), (1, 0, "user", "hi"), (None, 0, "user", "x"), (1, 1, "assistant", "<|im_end|>")], "conv_id long, turn long, role string, text string")
    got = {r.conv_id: r for r in chat.digest_conversations(turns.withColumn("parts", chat.text_parts("text"))).collect()}
    assert got[1].n_turns == 3 and got[1].loss_sha256 == hashlib.sha256(b"<|im_end|>").hexdigest() and got[None].loss_chars == 0
    assert got[1].turns_sha256 == hashlib.sha256(b"user\nhi\nassistant\n\nassistant\n<|im_end|>\n").hexdigest()
    assert chat.digest_conversations(turns.where("false").withColumn("parts", chat.text_parts("text"))).count() == 0
    long = spark.createDataFrame([(5, 0, "assistant", "<|x|>é" * 200_000, "clash", 7)], "conv_id long, turn long, role string, text string, formatted string, n_turns int")
    one = chat.digest_conversations(long.withColumn("parts", chat.text_parts("text"))).first()
    assert (one.n_turns, one.loss_chars) == (1, 1_200_000) and one.loss_sha256 == hashlib.sha256(("<|x|>é" * 200_000).encode()).hexdigest()


HARD = ["", " ", "  two  blanks ", "a\n\nb\tc", "日本語 🙂 <s> </s>", "x" * 3000, "<s> running </s>", "<0x41> fox <unk>", "ﬁne Ａ１ ① é e\u0301", "\u3000wide\u00a0blank ", "🙂🙂🙂 q🙂q", "tail   ", "the quick [user] [user][use] end"]


def test_sentencepiece(spark):
    spm = pytest.importorskip("sentencepiece")
    with open(sentencepiece.MODEL, "rb") as f:
        codec = sentencepiece.Codec(f.read())
    reference, back = spm.SentencePieceProcessor(model_file=sentencepiece.MODEL), sentencepiece.Decoder(codec.model)
    texts = [*HARD, "mixed ▁ marker", "▁x", *(t or "" for _, t in TEXTS)]
    ids = codec.encode(texts)
    assert [x.tolist() for x in ids] == reference.encode(texts) and [back.decode(x) for x in ids] == reference.decode([x.tolist() for x in ids])
    assert all(r.exact for r in sentencepiece.code_documents(docs(spark)).collect())
    assert sentencepiece.code_documents(empty(spark)).count() == 0


def test_sentencepiece_query_has_parity(spark):
    """The query's rows over the whole table against the public implementation."""
    spm = pytest.importorskip("sentencepiece")
    reference, where = spm.SentencePieceProcessor(model_file=sentencepiece.MODEL), "/root/testdata/sf0.001"
    texts = {r.doc_id: r.text or "" for r in spark.read.parquet(f"{where}/documents.parquet").collect()}
    got = {r.doc_id: (r.n_tokens, r.ids_sha256, r.decoded_sha256) for r in sentencepiece.op5_sentencepiece(spark, where).collect()}
    sha = lambda b: hashlib.sha256(b).hexdigest()
    want = {i: reference.encode(t) for i, t in texts.items()}
    assert got == {i: (len(x), sha(np.array(x, np.int32).tobytes()), sha(reference.decode(x).encode())) for i, x in want.items()}


def _field(number, value):
    def varint(n):
        out = b""
        while n > 127:
            out, n = out + bytes([n & 127 | 128]), n >> 7
        return out + bytes([n])

    if isinstance(value, int):
        return varint(number << 3) + varint(value)
    if isinstance(value, float):
        return varint(number << 3 | 5) + np.float32(value).tobytes()
    return varint(number << 3 | 2) + varint(len(value)) + value


@pytest.mark.parametrize("kind", [sentencepiece.UNIGRAM, sentencepiece.BPE])
@pytest.mark.parametrize("fallback", [True, False])
@pytest.mark.parametrize("mapped", [True, False])
@pytest.mark.parametrize("user", [True, False])
def test_models_of_all_kinds(kind, fallback, mapped, user):
    """Models put together from the public one's pieces: both types, with byte fallback, a character map and user-defined pieces or without."""
    spm = pytest.importorskip("sentencepiece")
    with open(sentencepiece.MODEL, "rb") as f:
        pieces = sentencepiece.parse_model(f.read()).pieces
    normal = [(p, s) for p, s, k in pieces if k == sentencepiece.NORMAL]
    spelled = {c for p, _ in normal[:2500] for c in p} if kind == sentencepiece.BPE else set()
    few = [x for i, x in enumerate(normal) if i < 2500 or len(x[0]) == 1 and (i % 5 or x[0] in spelled)]
    rows = [("<unk>", 0.0, 2), ("<s>", 0.0, 3), ("</s>", 0.0, 3), *([("[user]", 0.0, 4), ("[use", 0.0, 4)] if user else []), ("the", 0.0, 5) if not user else ("unused", 0.0, 5)]
    rows += [(f"<0x{b:02X}>", 0.0, 6) for b in range(256)] if fallback else []
    rows += [(p, s if kind == sentencepiece.BPE else -3 - i / 400, 1) for i, (p, s) in enumerate(few) if p not in {r[0] for r in rows}]
    model = b"".join(_field(1, _field(1, p.encode()) + _field(2, float(s)) + (_field(3, k) if k > 1 else b"")) for p, s, k in rows)
    model += _field(2, _field(3, kind) + _field(35, int(fallback)))
    chars = next((v for n, v in sentencepiece.fields(next(v for n, v in sentencepiece.fields(spm.SentencePieceNormalizer(rule_name="nmt_nfkc").serialized_model_proto()) if n == 3)) if n == 2), b"")
    model += _field(3, _field(1, b"own") + (_field(2, chars) if mapped else b"") + _field(3, 1) + _field(4, int(mapped)) + _field(5, 1))
    reference, codec = spm.SentencePieceProcessor(model_proto=model), sentencepiece.Codec(model)
    texts = [*HARD, *(t or "" for _, t in TEXTS)] + ([] if mapped else ["mixed ▁ marker", "▁x"])
    for t, ids in zip(texts, codec.encode(texts)):
        assert ids.tolist() == reference.encode(t), t
        assert sentencepiece.Decoder(codec.model).decode(ids) == reference.decode(ids.tolist()), t


def test_token_counts(spark):
    table = token_counts.limits(token_counts.length_histogram(docs(spark)))
    with open(token_counts.RANKS, "rb") as f:
        coder = token_counts.encoding(f.read())
    lengths = [len(coder.encode_ordinary(t or "")) for _, t in TEXTS]
    for limit in (0, 1, 100, 777, 10**6):
        assert token_counts.at_limit(table, limit).first().truncated_total == sum(min(x, limit) for x in lengths)
    assert token_counts.limits(token_counts.length_histogram(empty(spark))).count() == 0


def test_token_counts_query(spark):
    where = "/root/testdata/sf0.001"
    with open(token_counts.RANKS, "rb") as f:
        coder = token_counts.encoding(f.read())
    x = [len(coder.encode_ordinary(r.text or "")) for r in spark.read.parquet(f"{where}/documents.parquet").collect()]
    got = {r.context_limit: tuple(r)[1:] for r in token_counts.op6_token_counts(spark, where).collect()}
    assert got == {n: (x.count(n), sum(y >= n for y in x), sum(y for y in x if y >= n), len(x), sum(x), sum(min(y, n) for y in x), sum(y <= n for y in x) / len(x)) for n in set(x)}


def test_ranks_are_settled(spark):
    """Ranks against the exact solution of a small graph."""
    rng = np.random.default_rng(6)
    names = [f"h{i}" for i in range(12)]
    w = {(a, b): float(rng.integers(1, 5)) for a in names for b in names if a != b and rng.random() < 0.3}
    edges = spark.createDataFrame([(a, b, x) for (a, b), x in w.items()], "src string, dst string, w double")
    seeds = spark.createDataFrame([("trust", "h0", 3.0), ("trust", "h1", 1.0), ("distrust", "h5", 2.0)], "kind string, host string, weight double")
    got = {r.host: (r.trust, r.distrust) for r in url_filter.propagate(edges, seeds).collect()}
    for k, (start, turn) in enumerate((({"h0": 0.75, "h1": 0.25}, False), ({"h5": 1.0}, True))):
        m = np.zeros((12, 12))
        for (a, b), x in w.items():
            i, j = names.index(a), names.index(b)
            m[(j, i) if turn else (i, j)] += x
        total = m.sum(axis=1, keepdims=True)
        m = np.divide(m, total, out=np.zeros_like(m), where=total > 0)
        s = np.array([start.get(n, 0.0) for n in names])
        want = np.linalg.solve(np.eye(12) - url_filter.DAMPING * m.T, (1 - url_filter.DAMPING) * s)
        assert max(abs(got.get(n, (0, 0))[k] - x) for n, x in zip(names, want)) < 2 * url_filter.TOLERANCE


def test_urls(spark):
    rows = [(1, "http://a.example.com/en/75?x", None), (2, "https://b.com/en/#q", ""), (3, "ftp://B.NET/de/", "x"), (4, None, None), (5, "no scheme", None), (6, "http://evil.org/x", '<a href="http://good.net/">'), (7, "http://evil.org/es/1", None), (8, "http://c.example.net/de/88", None)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in url_filter.judge(pages).collect()}
    assert got[1] == ("a.example.com", "/en/75", "example.com/en/7", "allow") and got[2] == ("b.com", "/en/", "com/en/", "block") and got[3] == ("b.net", "/de/", "net/de/", "allow")
    assert got[4] == ("", "", None, "allow") and got[5] == ("", "", None, "allow") and got[6] == ("evil.org", "/x", None, "block") and got[8][2:] == ("example.net/de/8", "block")
    assert url_filter.judge(pages.where("false")).count() == 0
    more = spark.createDataFrame([*rows, rows[0], (9, "http://x.org/" + "a" * 100_000, None)], "page_id long, url string, html string").withColumn("host", F.lit("clash")).withColumn("rule", F.lit(1))
    again = url_filter.judge(more).collect()
    assert len(again) == 10 and {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in again if r.page_id < 9} == got
    few = url_filter.with_rule(pages.select("page_id", "url", url_filter.host_of(F.col("url")).alias("host"), url_filter.path_of(F.col("url")).alias("path")))
    url_filter.LITERAL_RULES, keep = 0, url_filter.LITERAL_RULES
    try:
        many = url_filter.with_rule(few.select("page_id", "url", "host", "path"))
        assert sorted(map(str, few.collect())) == sorted(map(str, many.collect()))
    finally:
        url_filter.LITERAL_RULES = keep


def test_pipeline_stages(spark, tmp_path):
    """Each stage on nulls, empty texts, repeated rows and ids, clashing names, and nothing at all."""
    import corpus_pipeline

    where = str(tmp_path)
    spark.createDataFrame([(i, i % 2) for i in range(1, 14)], "doc_id long, quality int").write.parquet(f"{where}/labels.parquet")
    spark.createDataFrame([(1, " ".join(W[100:112]))], "item_id long, text string").write.parquet(f"{where}/benchmark.parquet")
    same = " ".join(W[:60][::-1])
    rows = [*TEXTS, (None, None), (20, same), (20, same), (20, "quite another text under this id"), (21, same), (None, same)]
    frame = docs(spark, rows).withColumn("block", F.lit("b")).withColumn("row", F.lit(3)).withColumn("n_hit", F.lit(1)).withColumn("rest", F.lit(2))
    for name, stage in corpus_pipeline.STAGES:
        got = stage(spark, frame, where)
        kept = got.collect()
        assert stage(spark, frame.where("false"), where).count() == 0
        if "SentencePiece" in name:
            assert len(kept) == len(rows) and sorted(r.decoded for r in kept) == sorted(t or "" for _, t in rows)
            continue
        assert got.columns == frame.columns and {(r.lang, r.k, r.score, r.block, r.row, r.n_hit, r.rest) for r in kept} <= {("en", 1, 0.5, "b", 3, 1, 2)}
        count = Counter((r.doc_id, r.text) for r in kept)
        if "Jaccard" in name:
            assert count[20, same] == 1 and not count[21, same] and not count[None, same] and count[20, "quite another text under this id"] == 1
            assert count[None, None] == 1 and count[3, None] == 1 and count[4, ""] == 1 and count[6, "second text under one id"] == 1 and count[7, "a a a a " * 40] == 1 and not count[8, "a a a a " * 40]
        elif "decontamination" in name:
            assert not count[5, " ".join(W[100:260])] and count[None, None] == 1 and count[20, same] == 2
        elif "substring" in name:
            assert count[3, None] == 1 and count[None, None] == 1 and count[1, "x " + PASSAGE + " y"] == 1 and count[2, "tail words here"] == 1 and count[20, same] == 2 and not count[21, same] and not count[None, same]


def test_pipeline(spark):
    import corpus_pipeline

    where = "/root/testdata/sf0.001"
    got = {r.doc_id: r.decoded for r in corpus_pipeline.run(spark, where).collect()}
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{where}/documents.parquet").orderBy("doc_id").collect()]
    ranking = quality.fit(spark.read.parquet(f"{where}/documents.parquet"), spark.read.parquet(f"{where}/labels.parquet"))
    score = ranking.score(quality.features(pa.array([t for _, t in rows])))
    rows = [r for r, s in zip(rows, score) if s >= quality.CUT]
    sets = {i: {tuple(w[p:p + 5]) for p in range(len(w) - 4)} if len(w := t.encode().lower().split()) >= 5 else {tuple(w)} for i, t in rows}
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in sets:
        for b in sets:
            if a < b and 10 * len(sets[a] & sets[b]) >= 8 * len(sets[a] | sets[b]):
                p, q = sorted((find(a), find(b)))
                root[q] = p
    rows = [(i, t) for i, t in rows if find(i) == i]
    first, kept = {}, {}
    split = {i: t.encode().split() for i, t in rows}
    for i, w in split.items():
        for p in range(len(w) - 49):
            first[tuple(w[p:p + 50])] = min(first.get(tuple(w[p:p + 50]), i), i)
    for i, t in rows:
        w, gone = split[i], set()
        for p in range(len(w) - 49):
            if first[tuple(w[p:p + 50])] < i:
                gone.update(range(p, p + 50))
        if not gone:
            kept[i] = t
        elif len(gone) < len(w):
            kept[i] = b" ".join(x for k, x in enumerate(w) if k not in gone).decode()
    words = lambda t: re.findall(rb"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", t.encode().lower())
    bench = set()
    for r in spark.read.parquet(f"{where}/benchmark.parquet").collect():
        w = words(r.text)
        bench |= {tuple(w[p:p + 10]) for p in range(len(w) - 9)}
    assert got == {i: t for i, t in kept.items() if not any(tuple(words(t)[p:p + 10]) in bench for p in range(len(words(t)) - 9))}


def test_lm_words_in_bulk(monkeypatch):
    """Counts and codes of a slice equal those of one text after the other; no text is split into Python words, which took half a microsecond each."""
    rare = [f"r{i % 7}" for i in range(40)]
    texts = [None, "", " \t\x0b a  B\x1cb a zzz", " x", "Ünï ÜÄ q r ", "q" * 10 + " \r\n", " ".join(rare), "a b a"]
    ids = [1, None, 3, 4, 5, 6, 7, 7]
    batch = pa.record_batch({"doc_id": pa.array(ids, pa.int64()), "text": pa.array(texts, pa.string())})
    split = [(t or "").encode().lower().split() for t in texts]
    want = Counter(w for s in split for w in s) + Counter({b" end": len(texts)})
    for held in (1, lm_score.HELD):
        monkeypatch.setattr(lm_score, "HELD", held)
        got: Counter = Counter()
        for part in lm_score._count(iter([batch, batch.slice(2, 0)])):
            for w, c in zip(part.column("word").to_pylist(), part.column("c").to_pylist()):
                got[w] += c
        assert got == want
    voc = lm_score.Vocabulary([(b" end", len(texts)), (b"a", 4), (b"b", 2), (b"x", 1)], sum(want.values()), len(want), 3)

    class Shared:
        value = voc

    [out] = lm_score._encode(Shared)(iter([batch]))
    out.validate(full=True)
    for words, code, at, own, known, base in zip(split, *(out.column(c).to_pylist() for c in ("ids", "rare_at", "rare", "n_known", "base"))):
        code, at = np.frombuffer(code, voc.kind), np.frombuffer(at, np.int32)
        assert len(code) == len(words) + 1 and code[-1] == 0 and len(set(own)) == len(own)
        missing = [w for w in words if w not in voc.index]
        assert [own[i] for i in at] == missing and (code == lm_score.RARE).sum() == len(missing)
        assert [int(c) for c in code[:-1] if c != lm_score.RARE] == [int(voc.ids[voc.index[w]]) for w in words if w in voc.index]
        assert known == len(words) - len(missing) + 1
        assert abs(base - sum(np.log10({b"a": 4, b"b": 2, b"x": 1}[w] + 0.1) for w in words if w in voc.index) - np.log10(len(texts) + 0.1)) < 1e-9
    r = np.random.default_rng(1)
    model = lm_score.Gru(9, 5, 2)
    h, x = r.normal(size=(6, lm_score.HIDDEN)).astype("f4"), r.integers(0, 9, 6)
    assert np.allclose(model.stepper()(h, x), model.step(h, x), atol=1e-6)


@pytest.mark.parametrize("mean", [3, 40])
def test_rows_are_sorted_alone(mean):
    """Long rows need no sort under row numbers, which took most of the time of shingle sets and quality features."""
    r = np.random.default_rng(2)
    border = np.concatenate([[0], np.cumsum(r.integers(0, 2 * mean, 500))])
    values = r.integers(0, 50, border[-1]).astype(np.uint64)
    want = [sorted(values[a:b].tolist()) for a, b in zip(border, border[1:])]
    got = textkit.sort_rows(values, border)
    assert [got[a:b].tolist() for a, b in zip(border, border[1:])] == want
    row = np.repeat(np.arange(500), np.diff(border))
    assert quality._distinct(values, row, 500).tolist() == [len(set(w)) for w in want]
    assert not len(textkit.sort_rows(values[:0], np.zeros(4, int)))


KEPT = """
import re
from pathlib import Path

import numpy as np
import pyarrow as pa

from vertimine.llm import jaccard_join, sentencepiece


class Shared:
    value = Path(sentencepiece.MODEL).read_bytes()


def held():
    return sum(map(int, re.findall(r"Pss_Anon:\\\\s+(\\\\d+)", Path("/proc/self/smaps_rollup").read_text()))) / 1024


kept = []
for task in range(7):
    rng = np.random.default_rng(task)
    text = pa.array([" ".join(f"word{x:x}" for x in rng.integers(0, 1 << 40, 400)) for _ in range(250)])
    rows = pa.record_batch({"doc_id": pa.array(range(250)), "text": text})
    assert sum(b.num_rows for b in sentencepiece._code(Shared, 2, True)(iter([rows]))) == 250
    assert sum(b.num_rows for b in jaccard_join._emit(5, "0.8")(iter([rows]))) > 250
    kept.append(held())
print(kept[-1] - kept[1], kept)
"""


def test_worker_keeps_no_memory_of_its_tasks():
    """A Python worker serves task after task; what a tokenizer's threads had cached stayed with the worker, for each model a task had built."""
    run = subprocess.run([sys.executable, "-c", KEPT.replace("\\\\", "\\")], capture_output=True, text=True, timeout=300)
    assert not run.returncode, run.stderr
    assert float(run.stdout.split()[0]) < 30, run.stdout


def test_lean_sends_the_same_rows_in_pieces():
    rows = 3 * textkit.SENT_ROWS + 5
    given = [pa.record_batch({"a": np.arange(n)}) for n in (rows, 0, 7)]
    got = list(textkit.lean(lambda batches: (b for b in batches))(iter(given)))
    assert [b.num_rows for b in got] == [textkit.SENT_ROWS] * 3 + [5, 7]
    assert pa.Table.from_batches(got).equals(pa.concat_tables([pa.Table.from_batches([b]) for b in given]).combine_chunks())

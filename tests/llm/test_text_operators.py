"""The ten text operators against brute force, with nulls, empty and long texts, ties, repeated rows and empty tables."""

from __future__ import annotations

import hashlib
import math
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest

from mvcube.llm import bloom_lm, bwt_repeats, exact_dedup, jaccard_join, line_dedup, matroska, mil_quality, mixing, packing, rollup, setjoin, textops
from tests.llm.helpers import empty, frame, sample_texts, words_of

TOKENIZER = "word_bpe_49k.json"


@pytest.fixture(scope="module")
def texts():
    return sample_texts()


@pytest.fixture(scope="module")
def docs(spark, texts):
    return frame(spark, texts).repartition(5).cache()


def test_words_and_lines_match_python(texts):
    import pyarrow as pa

    column = pa.array([t for _, t in texts])
    raw, off = textops.buffers(column)
    starts, ends, hashes, first = textops.words(raw, off)
    got = [bytes(raw[a:b]).decode() for a, b in zip(starts, ends, strict=True)]
    assert got == [w for _, t in texts for w in words_of(t)]
    assert first.tolist() == np.cumsum([0, *[len(words_of(t)) for _, t in texts]]).tolist()
    same: dict[str, int] = {}
    assert all(same.setdefault(w, h) == h for w, h in zip(got, hashes.tolist(), strict=True)) and len(set(same.values())) == len(same)


# ---- exact de-duplication


def test_exact_dedup(spark, docs, texts):
    got = sorted(map(tuple, exact_dedup.exact_dedup(docs, digest=True).collect()), key=str)
    groups = defaultdict(list)
    for i, t in texts:
        groups[t or ""].append(i)
    expected = []
    for i, t in texts:
        members = groups[t or ""]
        keep = max((m for m in members if m is not None), default=None)
        expected.append((i, keep, len(members), i == keep, hashlib.sha256((t or "").encode()).hexdigest()))
    assert got == sorted(expected, key=str)
    assert exact_dedup.exact_dedup(empty(spark)).count() == 0


def test_exact_dedup_prefix_only_refines(spark):
    same_prefix = [(i, "x" * 300 + str(i % 2)) for i in range(6)]
    got = {r["doc_id"]: (r["keep_id"], r["group_size"]) for r in exact_dedup.exact_dedup(frame(spark, same_prefix)).collect()}
    assert got == {0: (4, 3), 2: (4, 3), 4: (4, 3), 1: (5, 3), 3: (5, 3), 5: (5, 3)}


# ---- mixing


def water_fill(sizes: dict, weights=(5, 2, 1), budget=1.5, cap=2.0) -> dict:
    names = sorted(sizes, key=lambda s: (s is None, s or ""))
    w = {s: weights[i % 3] for i, s in enumerate(names)}
    total, done, left = budget * sum(sizes.values()), {}, set(names)
    while left:
        share = (total - sum(done.values())) / sum(w[s] for s in left)
        over = [s for s in left if share * w[s] > cap * sizes[s]]
        if not over:
            return done | {s: share * w[s] for s in left}
        for s in over:
            done[s] = cap * sizes[s]
        left -= set(over)
    return done


def test_mixing_targets_and_copies(spark, docs, texts):
    named = docs.withColumn("source", mixing.F.when(mixing.F.col("doc_id") % 7 == 0, None).otherwise(mixing.F.col("source")))
    rows = mixing.mix_plan(named).collect()
    sizes: dict = defaultdict(int)
    for r in rows:
        sizes[r["source"]] += r["size"]
    expected = water_fill(sizes)
    assert all(math.isclose(r["target"], expected[r["source"]], rel_tol=1e-9, abs_tol=1e-6) for r in rows)
    assert sorted(r["size"] for r in rows) == sorted(len(words_of(t)) for _, t in texts)
    assert all(math.floor(r["rate"]) <= r["copies"] <= math.ceil(r["rate"]) <= 2 for r in rows)
    mixed = mixing.mix_documents(named)
    assert mixed.columns == docs.columns and mixed.count() == sum(r["copies"] for r in rows)
    assert sorted(map(tuple, mixing.mix_plan(named.repartition(3)).collect()), key=str) == sorted(map(tuple, rows), key=str)
    assert mixing.mix_plan(empty(spark)).count() == 0 and mixing.mix_documents(empty(spark)).count() == 0


def test_mixing_comes_near_targets(spark):
    many = frame(spark, [(i, "w " * (1 + i % 9)) for i in range(6000)], lambda i: "abc"[(i > 1000) + (i > 3000)])
    rows = mixing.mix_plan(many).collect()
    taken: dict = defaultdict(int)
    for r in rows:
        taken[r["source"]] += r["size"] * r["copies"]
    assert all(abs(taken[r["source"]] - r["target"]) < 0.06 * r["target"] for r in rows)


# ---- rollups


def test_rollup_is_additive_and_idempotent(spark, tmp_path):
    schema = "op string, source string, lang string, tokenizer string, tokens long, old_tokens long, junk int"
    made = lambda *rows: spark.createDataFrame([(*r, 1) for r in rows], schema)
    book = rollup.TokenRollup(spark, f"file://{tmp_path}/book")
    assert book.totals().count() == 0
    assert book.commit("a", made(("insert", "s", "en", "w", 10, None), ("insert", "s", "en", "w", 5, None), ("insert", None, "en", "w", None, None)))
    assert not book.commit("a", made(("insert", "s", "en", "w", 99, None)))
    assert book.commit("b", made(("delete", "s", "en", "w", None, 5), ("revise", "s", "en", "w", 12, 10)))
    expected = {("s", "en", "w", 1, 12), (None, "en", "w", 1, 0)}
    assert {tuple(r) for r in book.totals().collect()} == expected
    book.compact()
    assert {tuple(r) for r in book.totals().collect()} == expected
    assert not book.commit("b", made(("delete", "s", "en", "w", None, 12)))
    assert book.commit("c", made(("delete", "s", "en", "w", None, 12))) and book.commit("d", made().limit(0))
    book.compact()
    assert {tuple(r) for r in book.totals().collect()} == {(None, "en", "w", 1, 0)}
    with pytest.raises(Exception, match="unknown op"):
        book.commit("e", made(("upsert", "s", "en", "w", 1, None)))


# ---- media


def test_matroska_columns(spark, docs, texts):
    rows = matroska.media_columns(docs, keep_media=True).collect()
    by = {(r["doc_id"], r["n_bytes"]): r for r in rows}
    assert len(rows) == len(texts)
    for i, t in texts:
        body = (t or "").encode()
        payload = body + b"\xff" * (max(576, -(-len(body) // 576) * 576) - len(body))
        r = by[i, len(body)]
        assert (r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) == (len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-32:]))
        assert r["media_sha256"] == hashlib.sha256(r["media"]).hexdigest() and r["media_bytes"] == len(r["media"])
        media = matroska.parse_media(bytes(r["media"]))
        assert matroska.samples_of(bytes(r["media"]), media) == payload and media.doc_type == "matroska"
        assert {c[2] for c in media.cues} == {p[5] for p in media.packets}  # cues point at the clusters
    assert matroska.media_columns(empty(spark)).count() == 0


@pytest.mark.parametrize("lacing", [matroska.NO_LACING, matroska.XIPH, matroska.FIXED_SIZE, matroska.EBML_LACING])
def test_matroska_lacing_round_trip(lacing):
    frames = [b"a" * n for n in ((300, 300, 300) if lacing == matroska.FIXED_SIZE else (1, 600, 255, 254, 0, 77))]
    frames = frames[:1] if lacing == matroska.NO_LACING else frames
    m = matroska
    track = m.element(m.TRACKS, m.element(m.TRACK, m.number(m.NUMBER, 1) + m.number(m.FRAME_NS, 5_000_000)))
    group = m.element(m.GROUP, m.element(m.BLOCK, m.block(1, 7, frames, lacing)) + m.number(0x9B, 3) + m.number(0xFB, 1))
    cluster = m.element(m.CLUSTER, m.number(m.TIMESTAMP, 100) + group)
    for size in (m.element(m.SEGMENT, track + cluster)[4:], None):
        body = track + (cluster if size else m.CLUSTER.to_bytes(4, "big") + b"\xff" + cluster[len(cluster) - len(m.number(m.TIMESTAMP, 100) + group) :] + cluster)
        segment = m.SEGMENT.to_bytes(4, "big") + (size[: len(size) - len(body)] if size else b"\x01" + b"\xff" * 7) + body
        data = m._HEAD + segment
        got = m.parse_media(data)
        one = [data[o : o + s] for _, _, o, s, *_ in got.packets]
        assert one == frames * (1 if size else 2)
        assert [p[1] for p in got.packets][: len(frames)] == [107_000_000 + i * 5_000_000 for i in range(len(frames))]
        assert not any(p[4] for p in got.packets)


def test_matroska_errors_become_rows(spark):
    df = spark.createDataFrame([(1, bytearray(b"junk")), (2, bytearray(matroska.write_media(b"x" * 576))), (3, None)], "id long, media binary")
    rows = matroska.packet_table(df, "id", "media").collect()
    assert {r["id"]: r["error"] is not None for r in rows} == {1: True, 2: False, 3: True}


# ---- line de-duplication


def expected_lines(texts):
    order = sorted({(i is None, i or 0, t or "") for i, t in texts})
    seen, expected = [], {}
    for none, i, t in order:
        gone = []
        for k, line in enumerate(t.split("\n")):
            s = frozenset(words_of(line))
            if s and any(5 * len(s & x) >= 4 * len(s | x) for x in seen):
                gone.append(k)
            if s:
                seen.append(s)
        expected[None if none else i, len(t.encode())] = gone
    return expected


@pytest.mark.parametrize("limits", [{}, {"FIRST": 2}, {"HOT": 2}])
def test_line_dedup(spark, docs, texts, limits, monkeypatch):
    for name, value in limits.items():
        monkeypatch.setattr(setjoin, name, value)
    if "HOT" in limits:
        monkeypatch.setattr(setjoin, "hot_limit", lambda table: 2)
    rows = line_dedup.line_report(docs.withColumn("bytes", setjoin.F.octet_length("text"))).collect()
    expected = expected_lines(texts)
    assert len(rows) == len(texts)
    sizes = {i: len((t or "").encode()) for i, t in texts}
    assert {r["doc_id"]: r["removed"] for r in rows} == {i: expected[i, n] for i, n in sizes.items()}
    if not limits:
        kept = line_dedup.drop_lines(docs)
        assert kept.columns == docs.columns
        got = {r["doc_id"]: r["text"] for r in kept.collect()}
        for i, t in texts:
            left = "\n".join(x for k, x in enumerate((t or "").split("\n")) if k not in expected[i, sizes[i]])
            assert (got.get(i) or "") == left or (i not in got and not words_of(left))
        assert line_dedup.line_report(empty(spark)).count() == 0 and line_dedup.drop_lines(empty(spark)).count() == 0


# ---- n-gram Jaccard join


def expected_components(texts, n=3, num=9, den=10):
    sets = {}
    for i, t in texts:
        w = words_of(t, lower=True)
        sets[i] = frozenset(zip(*(w[k:] for k in range(n)), strict=False)) if len(w) >= n else frozenset([tuple(w)]) if w else frozenset()
    parent = {i: i for i in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    names = sorted(sets, key=lambda i: (i is None, i or 0))
    for a in names:
        for b in names:
            if sets[a] and sets[b] and den * len(sets[a] & sets[b]) >= num * len(sets[a] | sets[b]):
                x, y = sorted((find(a), find(b)), key=lambda i: (i is None, i or 0))
                parent[y] = x
    return {i: (len(sets[i]), find(i)) for i in sets}


@pytest.mark.parametrize("limits", [{}, {"REGION": 2}])
def test_jaccard_join(spark, docs, texts, limits, monkeypatch):
    for name, value in limits.items():
        monkeypatch.setattr(jaccard_join, name, value)
    rows = jaccard_join.join_documents(docs).collect()
    assert len(rows) == len(texts)
    assert {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in rows} == expected_components(texts)
    if not limits:
        assert jaccard_join.join_documents(empty(spark)).count() == 0


def test_region_pairs_lose_nothing():
    rng = np.random.default_rng(5)
    rule = jaccard_join.RULE
    pool = rng.integers(1, 1 << 62, 4000).astype(np.uint64)
    sets = []
    for c in range(6):
        core = rng.choice(pool, 120, replace=False)
        for _ in range(60):
            s = core.copy()
            s[rng.integers(0, 120, rng.integers(0, 12))] = rng.choice(pool, 1)
            sets.append(np.unique(s))
    e = np.zeros(len(sets), rule.dtype())
    owner = np.repeat(np.arange(len(sets)), [len(s) for s in sets])
    e["n"], e["key"] = [len(s) for s in sets], np.arange(len(sets))
    e["sig"] = setjoin.signatures(len(sets), owner, np.concatenate(sets), rule.words)
    met = [(int(a), int(b)) for i, j in jaccard_join.region_pairs(rule, setjoin.columns_of(rule, e), np.arange(len(sets)), np.arange(len(sets))) for a, b in zip(i, j, strict=True)]
    found = set(met)
    assert all(a > b for a, b in found)
    for a in range(len(sets)):
        for b in range(a):
            both = len(np.intersect1d(sets[a], sets[b]))
            if 10 * both >= 9 * (len(sets[a]) + len(sets[b]) - both):
                assert (a, b) in found


def test_keep_one_each(spark, docs, texts):
    kept = jaccard_join.keep_one_each(docs)
    assert kept.columns == docs.columns
    groups = expected_components(texts, 5, 4, 5)
    got = Counter(r["doc_id"] for r in kept.collect())
    empties = {i for i, (n, _) in groups.items() if not n}
    assert {i for i in got if i not in empties} == {c for n, c in groups.values() if n}
    assert all(v == 1 for i, v in got.items() if i not in empties)
    assert jaccard_join.keep_one_each(empty(spark)).count() == 0


# ---- quality classifier


def test_quality_classifier_learns_and_scores(spark, docs):
    clean = [(i, " ".join(f"word{(i * 31 + k * k) % 97}" for k in range(80))) for i in range(0, 200)]
    junk = [(i, " ".join(f"W{(i * 17 + k) % 89}!!" for k in range(80))) for i in range(1000, 1100)]
    table = frame(spark, clean + junk)
    labels = spark.createDataFrame([(i, int(i < 1000), 0) for i, _ in clean + junk] + [(0, None, 0)], "doc_id long, quality int, toxic int")
    model = mil_quality.fit_from_tables(table, labels)
    rows = mil_quality.score_quality(table, model).collect()
    held = [r for r in rows if zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0]
    assert held and all(r["predicted"] == int(r["doc_id"] < 1000) for r in held)
    kept = mil_quality.keep_quality(table, model)
    assert kept.columns == table.columns and {r["doc_id"] for r in kept.collect()} == {r["doc_id"] for r in rows if r["score"] >= 0.3}
    odd = mil_quality.score_quality(docs, model).collect()
    assert len(odd) == docs.count() and all(0 <= r["score"] <= 1 and 0 < r["top_weight"] <= 1.0001 for r in odd)
    assert mil_quality.score_quality(empty(spark), model).count() == 0


def test_quality_without_labels_gives_the_prior(spark, docs):
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    model = mil_quality.fit_from_tables(docs, none)
    assert {r["score"] for r in mil_quality.score_quality(docs, model).collect()} == {0.5}


def small_model(rng, d=5):
    h, g = 4, 3
    shapes = {"enc": (d, h), "enc_b": (h,), "v": (h, g), "u": (h, g), "gate": (g,), "out": (h,), "out_b": (1,)}
    return mil_quality.AttentionMil(np.zeros(d), np.ones(d), {k: rng.normal(size=v) for k, v in shapes.items()}, 0.5)


def test_attention_gradient_is_right():
    rng = np.random.default_rng(0)
    x, first, y = rng.normal(size=(12, 5)), np.array([0, 5, 6, 12]), np.array([1.0, 0.0, 1.0])
    model = small_model(rng)

    def loss():
        p = model.forward(x, first)["p"]
        return -np.mean(y * np.log(p) + (1 - y) * np.log(1 - p))

    for name, got in model.gradients(x, first, y).items():
        w = model.w[name]
        for at in np.ndindex(w.shape):
            old = w[at]
            w[at] = old + 1e-6
            up = loss()
            w[at] = old - 1e-6
            down = loss()
            w[at] = old
            assert math.isclose((up - down) / 2e-6, got[at], rel_tol=1e-4, abs_tol=1e-8), name


def test_attention_forward_equals_a_plain_twin():
    rng = np.random.default_rng(1)
    x, first = rng.normal(size=(12, 5)), np.array([0, 5, 6, 12])
    model = small_model(rng)
    w, got = model.w, model.forward(x, first)
    sigmoid = lambda v: 1 / (1 + math.exp(-v))
    for d in range(3):
        hidden, gates = [], []
        for i in range(first[d], first[d + 1]):
            h = [math.tanh(sum(x[i, a] * w["enc"][a, b] for a in range(5)) + w["enc_b"][b]) for b in range(4)]
            t = [math.tanh(sum(h[a] * w["v"][a, b] for a in range(4))) for b in range(3)]
            u = [sigmoid(sum(h[a] * w["u"][a, b] for a in range(4))) for b in range(3)]
            hidden.append(h)
            gates.append(math.exp(sum(t[b] * u[b] * w["gate"][b] for b in range(3))))
        share = [g / sum(gates) for g in gates]
        z = [sum(a * h[b] for a, h in zip(share, hidden, strict=True)) for b in range(4)]
        assert math.isclose(got["p"][d], sigmoid(sum(z[b] * w["out"][b] for b in range(4)) + w["out_b"][0]), rel_tol=1e-9)
        assert np.allclose(got["a"][first[d] : first[d + 1]], share)


def test_fit_learns_a_separable_rule():
    rng = np.random.default_rng(0)
    x, first = rng.normal(size=(30, mil_quality.DENSE + mil_quality.BUCKETS)).astype(np.float32), np.array([0, 7, 8, 20, 30])
    model = mil_quality.fit(x, first, np.array([0, 1, 0, 1]), epochs=150)
    assert (model.scores(x, first)[0] > 0.5).tolist() == [False, True, False, True]
    assert np.allclose(np.add.reduceat(model.scores(x, first)[1], first[:-1]), 1, atol=1e-5)


def test_compaction_keeps_a_batch_that_commits_meanwhile(spark, tmp_path):
    made = spark.createDataFrame([("insert", "s", "en", "w", 10, None)], "op string, source string, lang string, tokenizer string, tokens long, old_tokens long")
    book = rollup.TokenRollup(spark, f"file://{tmp_path}/book")
    book.commit("a", made)
    looked = book._state
    book._state = lambda: (looked(), rollup.TokenRollup(spark, book.path).commit("b", made))[0]
    book.compact()
    del book._state
    assert {tuple(r) for r in book.totals().collect()} == {("s", "en", "w", 2, 20)}


# ---- packing


def test_packing(spark, docs, texts):
    from mvcube import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path(TOKENIZER)
    whole = Tokenizer.from_file(path)
    pieces = packing.token_pieces(docs, path, capacity=64)
    rows = packing.pack(pieces, ["doc_id", "piece", "ids_crc32"], capacity=64).collect()
    ids = Counter()
    for i, t in texts:
        tokens = [*whole.encode(t or "", add_special_tokens=False).ids, 1]
        for p, a in enumerate(range(0, len(tokens), 64)):
            part = tokens[a : a + 64]
            ids[i, p, a, len(part), zlib.crc32(np.array(part, "<u4").tobytes())] += 1
    assert Counter((r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in rows) == ids
    by = defaultdict(list)
    for r in rows:
        by[r["sequence_id"]].append((r["offset"], r["length"]))
    for spans in by.values():
        at = 0
        for offset, length in sorted(spans):
            assert offset == at
            at += length
        assert at <= 64
    total = sum(r["length"] for r in rows)
    assert len(by) <= -(-total // 64) + 3
    assert packing.pack(packing.token_pieces(empty(spark), path), ["doc_id", "piece", "ids_crc32"]).count() == 0


def test_plan_pairs_large_items_at_most_twice():
    rng = np.random.default_rng(1)
    sizes = np.minimum(4096, rng.lognormal(6.5, 1, 20000).astype(int) + 1)
    histogram = dict(zip(*(a.tolist() for a in np.unique(sizes, return_counts=True)), strict=True))
    table = packing.plan_slots(histogram)
    per_bin: dict = defaultdict(int)
    for s, first, base, each, _ in table.tolist():
        n = next((f for t, f, *_ in table.tolist() if t == s and f > first), histogram[s]) - first
        for b in range(-(-n // each)):
            per_bin[base + b] += each if 3 * s > 4096 else 0
    assert max(per_bin.values()) <= 2


# ---- language model


def held_by_crc(i) -> bool:
    return i is not None and zlib.crc32(str(i).encode()) % 7 == 2


def exact_scores(texts, held):
    """The model with exact counts of words and word pairs."""
    one, two = Counter(), Counter()
    for i, t in texts:
        if not held(i):
            tokens = [*words_of(t, True), "\0"]
            one.update(tokens)
            two.update(zip(["\1", *tokens], tokens, strict=False))
    n, v, ends = sum(one.values()), len(one), one["\0"]
    out = []
    for i, t in texts:
        tokens = [*words_of(t, True), "\0"]
        score = 0.0
        for a, b in zip(["\1", *tokens], tokens, strict=False):
            score += math.log10((two[a, b] + bloom_lm.PRIOR * (one[b] + 1) / (n + v + 1)) / ((ends if a == "\1" else one[a]) + bloom_lm.PRIOR))
        out.append((i, len(tokens), score))
    return out, one


@pytest.mark.parametrize("limits", [{}, {"HEAVY": 8, "SLICE_BYTES": 64, "KEEP_SLICES": 1, "FLUSH_TOKENS": 50, "CHUNK_BYTES": 400}])
def test_bloom_lm(spark, docs, texts, limits, monkeypatch):
    for name, value in limits.items():
        monkeypatch.setattr(bloom_lm, name, value)
    train = ~bloom_lm.F.coalesce(bloom_lm.F.crc32(bloom_lm.F.col("doc_id").cast("string").cast("binary")) % 7 == 2, bloom_lm.F.lit(False))
    rows = bloom_lm.score_documents(docs, train).collect()
    twin, counts = exact_scores(texts, held_by_crc)
    n, v = sum(counts.values()), len(counts)
    assert len(rows) == len(texts) and {r["train_tokens"] for r in rows} == {n}
    by = {(r["doc_id"], r["n_tokens"]): r for r in rows}
    for (i, t), (_, size, score) in zip(texts, twin, strict=True):
        tokens = [*words_of(t, True), "\0"]
        r = by[i, size]
        assert r["held_out"] == held_by_crc(i) and r["n_known"] == sum(counts[w] > 0 for w in tokens)
        assert math.isclose(r["base_score"], sum(math.log10((counts[w] + 1) / (n + v + 1)) for w in tokens), rel_tol=1e-9)
        assert r["score"] <= 0 and abs(r["score"] - score) <= 0.15 * abs(score) + 0.05 * size + 1
    for part in (True, False):
        got = sum(by[i, size]["score"] for i, size, _ in twin if held_by_crc(i) == part)
        assert math.isclose(got, sum(s for i, _, s in twin if held_by_crc(i) == part), rel_tol=0.01)
    assert bloom_lm.score_documents(empty(spark), bloom_lm.F.lit(True)).count() == 0


def test_bloom_scores_do_not_depend_on_partitions(spark, docs):
    train = bloom_lm.F.col("doc_id") % 5 != 0
    before = spark.conf.get("spark.sql.shuffle.partitions")
    scores = []
    for parts in (8, 64):
        spark.conf.set("spark.sql.shuffle.partitions", parts)
        scores.append(sorted((str(r["doc_id"]), r["n_tokens"], r["score"]) for r in bloom_lm.score_documents(docs.repartition(parts // 4), train).collect()))
    spark.conf.set("spark.sql.shuffle.partitions", before)
    assert scores[0] == scores[1]


def test_probabilities_sum_to_one():
    one, two = {"a": 5, "b": 3, "c": 1}, {"a": 2, "b": 3}  # what follows "a", which comes five times
    n, v = sum(one.values()), len(one)
    p = lambda w: (two.get(w, 0) + bloom_lm.PRIOR * (one.get(w, 0) + 1) / (n + v + 1)) / (one["a"] + bloom_lm.PRIOR)
    assert math.isclose(p("a") + p("b") + p("c") + p("unknown"), 1)


def test_log_levels_are_monotone():
    counts = np.arange(1, 5000)
    levels = bloom_lm.levels_of(counts)
    assert (np.diff(levels) >= 0).all() and levels[0] == 1
    assert (np.abs(np.log(bloom_lm.count_of(levels) / counts)) <= math.log(bloom_lm.LEVEL_BASE)).all()
    assert bloom_lm.count_of(levels)[:3].tolist() == [1, 2, 3]


def test_packed_counts_round_trip():
    rng = np.random.default_rng(4)
    hashes = np.unique(rng.integers(0, 1 << 63, 999).astype(np.uint64) * np.uint64(2))
    counts = rng.integers(1, 4, len(hashes)).astype(np.int64)
    for n in (0, 1, len(hashes)):
        got = bloom_lm.unpack_counts(bloom_lm.pack_counts(hashes[:n], counts[:n]))
        assert np.array_equal(got[0], hashes[:n]) and np.array_equal(got[1], counts[:n])


# ---- repeated byte strings


def covered(blobs: list[bytes], length: int) -> list[bytearray]:
    count = Counter(b[i : i + length] for b in blobs for i in range(len(b) - length + 1))
    out = []
    for b in blobs:
        cover = bytearray(len(b))
        for i in range(len(b) - length + 1):
            if count[b[i : i + length]] > 1:
                cover[i : i + length] = b"\1" * length
        out.append(cover)
    return out


def test_bwt_repeats(spark, docs, texts):
    rows = bwt_repeats.remove_repeats(docs, keep_bytes=True).collect()
    by = {(r["doc_id"], r["n_bytes"]): r for r in rows}
    assert len(rows) == len(texts)
    blobs = [(t or "").encode() for _, t in texts]
    for (i, _), b, cover in zip(texts, blobs, covered(blobs, 200), strict=True):
        left = bytes(x for x, c in zip(b, cover, strict=True) if not c)
        r = by[i, len(b)]
        assert (r["n_removed"], r["kept_sha256"], bytes(r["kept"])) == (sum(cover), hashlib.sha256(left).hexdigest(), left)
        assert r["n_spans"] == sum(cover[k] and (not k or not cover[k - 1]) for k in range(len(b)))
    assert bwt_repeats.remove_repeats(empty(spark)).count() == 0


def test_merged_transforms_equal_a_direct_sort():
    rng = np.random.default_rng(2)
    texts = [bytes(rng.choice(list(b"ab"), rng.integers(1, 60)).astype(np.uint8)) for _ in range(9)]
    groups = [texts[0:4], texts[4:6], texts[6:9]]
    made = [bwt_repeats.transform(g) for g in groups]
    merged, prefix = bwt_repeats.merge_transforms([b for _, b in made], 64)
    joined = [b"".join(t + b"\0" for t in g) for g in groups]
    suffixes = [j[o:].split(b"\0")[0] + b"\0" for j, (order, _) in zip(joined, made, strict=True) for o in order.tolist()]
    suffixes = [suffixes[i] for i in merged.tolist()]
    assert [s for s in suffixes if s != b"\0"] == sorted(s for s in suffixes if s != b"\0")
    for a, b, lcp in zip(suffixes, suffixes[1:], prefix[1:].tolist(), strict=False):
        common = next((k for k in range(min(len(a), len(b))) if a[k] != b[k]), min(len(a), len(b)))
        assert lcp == min(common, len(a) - 1, len(b) - 1)


def test_runs_that_repeat_inside(spark):
    inner = "".join(chr(97 + (i * i) % 23) for i in range(60))
    rows = bwt_repeats.remove_repeats(frame(spark, [(1, inner * 5 + "tail"), (2, "z" * 260), (3, inner * 2)])).collect()
    assert {r["doc_id"]: r["n_removed"] for r in rows} == {1: 300, 2: 260, 3: 0}

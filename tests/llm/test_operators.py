"""Each operator on its oracle or on brute force, and on awkward tables."""

import hashlib
import math
import zlib
from collections import Counter

import numpy as np
import pytest

from fragrank.llm import common, exact_dedup, line_dedup, lm_ppm, media, mixing, near_dup, piece_dropout, sharding, toxicity, url_filter
from tests.conftest import SMALL

ORACLES = ["op1_hash_tree", "op2_url_filter", "op3_cuckoo_dedup", "op7_ipf_mixing", "op10_line_spread"]


@pytest.mark.parametrize("name", ORACLES)
def test_oracle(agrees, name):
    agrees(name)


def lower_words(text):
    return (text or "").encode().translate(common.LOWER_BYTES).split()


# 1 sharding


def leaves(weights):
    """Two regions of two racks of two shards with these weights."""
    return [sharding.Leaf(n // 4, n // 2, n, w) for n, w in enumerate(weights)]


@pytest.mark.parametrize("heavier", [2.0, 0.25])
def test_tree_confines_movement(spark, heavier):
    ids = spark.range(8_000).selectExpr("id doc_id", "cast(id as string) text")
    rows = sharding.place(ids, leaves([1.0] * 8), leaves([1.0] * 5 + [heavier] + [1.0] * 2)).toPandas()
    assert rows["shard"].value_counts().between(880, 1_120).all()
    assert abs((rows["grown_shard"] == 5).mean() - heavier / (7 + heavier)) < 0.02
    before, after = rows["shard"], rows["grown_shard"]
    rows = rows[before != after].assign(was=before, now=after)
    assert 0 < len(rows)
    crossed = rows[rows["was"] // 4 != rows["now"] // 4]  # between regions: only with the changed one, and one way
    assert set((crossed["now"] if heavier > 1 else crossed["was"]) // 4) == {1}
    inside = rows[(rows["was"] // 4 == 1) & (rows["now"] // 4 == 1)]  # between racks of the changed region
    racks = inside[inside["was"] // 2 != inside["now"] // 2]
    assert set((racks["now"] if heavier > 1 else racks["was"]) // 2) == {2}
    shards = inside[inside["was"] // 2 == inside["now"] // 2]
    assert set(shards["now"] if heavier > 1 else shards["was"]) <= {5} and not len(rows[(rows["was"] < 4) & (rows["now"] < 4)])


def test_slots_are_gapless(spark):
    rows = sharding.place(spark.range(3_000).selectExpr("id doc_id", "cast(id as string) text"), leaves([1, 2, 1, 1, 3, 1, 1, 0.5])).toPandas()
    for _, part in rows.groupby("shard"):
        assert sorted(part["slot"]) == list(range(len(part)))
    assert abs((rows["shard"] == 4).mean() - 3 / 10.5) < 0.03


@pytest.mark.parametrize("n", [1, 4, 8, 11])
def test_one_more_shard_takes_rows_only_into_itself(spark, n):
    ids = spark.range(500).selectExpr("id doc_id", "'' text")
    tree = sharding.balanced_tree(n)
    for _ in range(2):
        rows = sharding.place(ids, tree, sharding.grown(tree)).toPandas()
        assert set(rows.loc[rows["shard"] != rows["grown_shard"], "grown_shard"]) <= {len(tree)}
        tree = sharding.grown(tree)


def test_a_row_draws_on_its_way_alone(spark):
    wide = [sharding.Leaf(r, 20 * r + k, 400 * r + 20 * k + s) for r in range(20) for k in range(20) for s in range(20)]
    rows = sharding.place(spark.range(200).selectExpr("id doc_id", "'' text"), wide).toPandas()
    assert ((rows["shard"] // 20 == rows["rack"]) & (rows["rack"] // 20 == rows["region"])).all()
    assert sharding.levels(wide)[0][0] == dict.fromkeys(range(20), 400.0)


def test_shards_of_awkward_rows(awkward, nothing):
    rows = sharding.place(awkward, sharding.balanced_tree(8)).toPandas()
    assert len(rows) == 13 and rows["grown_shard"].isna().all()
    assert sorted(rows.loc[rows["doc_id"].isna(), "size"])[0] == 1
    for _, part in rows.groupby("shard"):
        assert sorted(part["slot"]) == list(range(len(part)))
    assert sharding.place(nothing, sharding.balanced_tree(8)).count() == 0
    with pytest.raises(ValueError):
        sharding.place(awkward, [sharding.Leaf(0, 0, 0, 0.0)])


# 2 url filters


def test_urls(spark):
    urls = {
        "http://A.Example.COM/en/7x?q": ("a.example.com", "/en/7x", "example.com/en/7", "allow"),
        "http://b.com/en/": ("b.com", "/en/", "com/en/", "block"),
        "http://notexample.net/de/81": ("notexample.net", "/de/81", "net/de/", "allow"),
        "x://example.net/de/8#f": ("example.net", "/de/8", "example.net/de/8", "block"),
        "http://h?x://org/es/": ("h", "", None, "allow"),
        "no scheme/en/": ("", "", None, "allow"),
        None: ("", "", None, "allow"),
        "http://": ("", "", None, "allow"),
        "http://org/es/" + "y" * 50_000: ("org", "/es/" + "y" * 50_000, "org/es/", "block"),
    }
    pages = spark.createDataFrame([(k, u, "x", "x", "x") for k, u in enumerate([*urls, None])], "page_id long, url string, host string, short string, hit string")
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in url_filter.judge(pages, url_filter.RULES).collect()}
    assert got == dict(enumerate([*urls.values(), urls[None]]))
    shuffled = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in url_filter.judge(pages, url_filter.RULES, broadcast_rules=0).collect()}
    assert shuffled == got
    assert url_filter.judge(pages.limit(0), url_filter.RULES).count() == 0
    assert {r.verdict for r in url_filter.judge(pages, [], "block").collect()} == {"block"}


# 3 exact dedup


def test_cuckoo_index_grows_merges_and_deletes():
    digests = [hashlib.sha256(str(k).encode()).digest() for k in range(3_000)]
    index = exact_dedup.CuckooIndex(8)
    for k, d in enumerate(digests):
        assert index.add(d, k, 1)
    assert index.resizes >= 7 and index.live == 3_000 and all(d in index for d in digests)
    assert not index.add(digests[5], 2, 3) and index.find(digests[5])[1:] == [2, 4]
    assert index.remove(digests[5], 3) and digests[5] in index
    assert index.remove(digests[5]) and digests[5] not in index and index.live == 2_999
    assert not index.remove(digests[5])
    assert index.add(digests[5], 9, 1) and index.find(digests[5])[1:] == [9, 1]
    same_place = [digests[0][:10] + bytes([k]) * 22 for k in range(6)]
    for d in same_place:
        index.add(d, 1, 1)
    assert all(d in index for d in same_place) and digests[0] in index


def test_index_changes(spark):
    digest = lambda x: f"unhex(sha2({x}, 256)) digest"
    rows = spark.range(200).selectExpr(digest("cast(id % 50 as string)"), "id keep_id")
    index = exact_dedup.build_index(rows)
    gone = spark.range(60).where("id < 20 or id >= 55").selectExpr(digest("cast(id % 50 as string)"), "id keep_id")
    gone = gone.unionByName(spark.range(4).selectExpr(digest("'40'"), "40 + 50 * id keep_id")).unionByName(spark.range(1).selectExpr(digest("'unknown'"), "1L keep_id"))
    later = spark.range(3).selectExpr(digest("'new'"), "777L + id keep_id")
    after, members = exact_dedup.apply_changes(index, rows, later, gone)
    alive = rows.unionByName(later).toPandas()
    lost = set(gone.toPandas().itertuples(index=False, name=None))
    alive = alive[[(d, i) not in lost for d, i in alive.itertuples(index=False, name=None)]]
    due = {d: (int(g["keep_id"].min()), len(g)) for d, g in alive.groupby("digest")}
    assert {bytes(r.digest): (r.keep_id, r.n) for r in after.collect()} == {bytes(d): x for d, x in due.items()}
    assert len(due) == 50 and members.count() == len(alive)
    same, _ = exact_dedup.apply_changes(index, rows)
    assert same.count() == 50


def test_exact_groups_of_awkward_rows(awkward, nothing):
    rows = exact_dedup.exact_groups(awkward).toPandas().astype(object)
    assert len(rows) == 13
    by = {k: g for k, g in rows.groupby("text_sha256")}
    empty = by[hashlib.sha256(b"").hexdigest()]
    assert len(empty) == 3 and set(empty["keep_id"]) == {4} and int(empty["kept"].sum()) == 1
    assert len(by[hashlib.sha256(b" ").hexdigest()]) == 1
    first = rows[rows["doc_id"] == 1].iloc[0]
    assert first["group_size"] == 2 and rows[rows["doc_id"] == 2].iloc[0]["keep_id"] == 1
    assert rows[rows["doc_id"] == 7]["kept"].all()
    assert exact_dedup.exact_groups(nothing).count() == 0


# 4 pieces


@pytest.fixture(scope="module")
def vocabulary():
    return piece_dropout.Vocabulary.read()


def test_no_dropout_is_the_library(spark, awkward, vocabulary):
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=piece_dropout.MODEL)
    texts = [r.text for r in awkward.collect() if r.text is not None and "▁" not in r.text and len(r.text) < 1_000 and r.text]
    texts += [r.text for r in spark.read.parquet(f"{SMALL}/documents.parquet").limit(60).collect()]
    for text, ids in zip(texts, piece_dropout.Encoder(vocabulary, 0.0).encode_many(texts, texts), strict=True):
        assert ids.tolist() == model.encode(text)


def test_bulk_merging_is_the_agenda(vocabulary):
    encoder = piece_dropout.Encoder(vocabulary, 0.3, 3)
    chunks = [" hello", " internationalization", " Ééêan", " a", "\n", "   ", " 日本x", " " + "ab" * 60, "▁", " ononedth"]
    for n in range(20):
        keys = np.arange(len(chunks), dtype=np.uint64) * np.uint64(7919) + np.uint64(n)
        ids, place, count = piece_dropout.segment_many(chunks, vocabulary, encoder.table, keys, encoder.rate)
        assert [ids[p : p + n].tolist() for p, n in zip(place, count, strict=True)] == [piece_dropout.segment(c, vocabulary, int(k), encoder.rate) for c, k in zip(chunks, keys, strict=True)]


def test_dropout_varies_and_repeats(vocabulary):
    text = "internationalization of the quick brown fox " * 20
    one, same, other = (piece_dropout.Encoder(vocabulary, 0.1, s).encode(text, 5).tolist() for s in (1, 1, 2))
    plain = piece_dropout.Encoder(vocabulary, 0.0).encode(text, 5).tolist()
    assert one == same != other and len(one) > len(plain)
    assert piece_dropout.Encoder(vocabulary, 0.1, 1).encode(text, 6).tolist() != one
    assert len(piece_dropout.Encoder(vocabulary, 1.0).encode("abc def", 1)) == 8


def test_every_occurrence_has_its_own_draws(vocabulary):
    encoder, documents, chunk = piece_dropout.Encoder(vocabulary, 0.1), 3_000, " internationalization"
    cuts = Counter(tuple(x.tolist()) for x in encoder.encode_many([chunk[1:]] * documents, list(range(documents))))
    assert len(cuts) > 16
    text = " ".join(["internationalization", "日本x", "the", "ab" * 60, "the"] * 50)
    chunks = piece_dropout.CHUNK.findall(" " + text)
    own = int.from_bytes(piece_dropout.blake2b(b"0/7", digest_size=8).digest(), "little")
    keys = common.mix64(np.arange(len(chunks), dtype=np.uint64) + np.uint64(own))
    due = [i for c, k in zip(chunks, keys.tolist(), strict=True) for i in piece_dropout.segment(c, vocabulary, k, encoder.rate)]
    assert encoder.encode(text, 7).tolist() == due


def test_pieces_decode_to_the_text(awkward, nothing):
    encoded = piece_dropout.encode_documents(awkward)
    rows = encoded.collect()
    assert len(rows) == 13 and all(r.lossless for r in rows) and all(r.n_pieces == len(r.ids or []) for r in rows)
    texts = sorted((r.text for r in awkward.collect()), key=str)
    assert sorted((r.text for r in piece_dropout.decode_documents(encoded).collect()), key=str) == texts
    assert piece_dropout.encode_documents(nothing).count() == 0


# 5 toxicity


def test_ordinal_gradient_orders_grades():
    rows, grades = [[0]] * 50 + [[0, 1]] * 50 + [[]] * 100, np.array([1] * 50 + [2] * 50 + [0] * 100)
    weights, thresholds = toxicity.fit_ordinal(rows, grades, 2)
    model = toxicity.OrdinalModel({}, weights, thresholds)
    assert thresholds[0] < thresholds[1]
    severity = model.chances(np.array([0.0, weights[0], weights.sum()])).sum(1)
    assert severity[0] < 0.2 and 0.8 < severity[1] < 1.2 and severity[2] > 1.8


def test_fit_and_score_against_brute_force(spark):
    """The fitted loss is the least there is, and a score is the plain sum of a text's weights."""
    draw = np.random.default_rng(4)
    rows = [sorted(draw.choice(6, draw.integers(0, 5), replace=False).tolist()) for _ in range(400)]
    grades = np.array([min(2, max(0, sum(k in (0, 2) for k in x) + int(draw.integers(-1, 2)))) for x in rows])
    weights, thresholds = toxicity.fit_ordinal(rows, grades, 6, steps=3_000)

    def loss(w, t):
        total = 0.0
        for x, g in zip(rows, grades, strict=True):
            above = [1.0, *(1 / (1 + math.exp(-(sum(w[k] for k in x) - c))) for c in t), 0.0]
            total -= math.log(above[g] - above[g + 1])
        return total / len(rows) + 5e-7 * float(np.square(w).sum())

    least = loss(weights, thresholds)
    for k in range(8):
        for move in (-0.05, 0.05):
            w, t = weights.copy(), thresholds.copy()
            (w if k < 6 else t)[k if k < 6 else k - 6] += move
            assert loss(w, t) > least
    model = toxicity.OrdinalModel({"=bad": 0, "bad*": 1, "wors*": 2}, np.array([2.0, 0.5, 1.25]), np.array([1.0, 3.0]), 0.6)
    texts = {1: "Bad badly.", 2: "worse WORST, bad", 3: "fine", 4: None, 5: ""}
    sums = {1: 2.5, 2: 3.75, 3: 0.0, 4: 0.0, 5: 0.0}
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    for r in toxicity.score(docs, model).collect():
        one, two = (1 / (1 + math.exp(c - sums[r.doc_id])) for c in (1.0, 3.0))
        assert math.isclose(r.p_toxic, one) and math.isclose(r.p_severe, two) and math.isclose(r.severity, one + two)
        assert r.rejected == (one >= 0.6) and r.grade == int(np.argmax([1 - one, one - two, two]))


def test_given_grades_are_learned(spark):
    words = {0: "calm and mild", 1: "rude and mild", 2: "vile and rude"}
    docs = spark.createDataFrame([(k, f"{words[k % 3]} text {k}") for k in range(300)], "doc_id long, text string")
    labels = spark.createDataFrame([(k, int(k % 3 > 0), k % 3) for k in range(300)], "doc_id long, toxic int, grade int")
    judged = toxicity.score(docs, toxicity.train(docs, labels)).toPandas()
    assert (judged["grade"] == judged["doc_id"] % 3).all()


def test_held_out_toxicity(spark):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.1/{t}.parquet") for t in ("documents", "labels"))
    model = toxicity.train(docs, labels.where("doc_id % 2 = 0"))
    judged = toxicity.score(docs.join(labels.where("doc_id % 2 = 1"), "doc_id"), model).join(labels, "doc_id").toPandas()
    bad = judged["toxic"] == 1
    assert judged[bad]["rejected"].mean() > 0.8 and judged[~bad]["rejected"].mean() < 0.01
    assert judged[bad]["severity"].mean() > 10 * judged[~bad]["severity"].mean()


def test_toxicity_of_awkward_rows(spark, awkward, nothing):
    labels = spark.createDataFrame([(1, 1, 0), (1, 1, None), (3, 0, 1), (None, 1, 1), (99, 0, 1)], "doc_id long, quality int, toxic int")
    model = toxicity.train(awkward, labels)
    assert toxicity.score(awkward, model).count() == 13
    kept = toxicity.keep_clean(awkward, model)
    assert kept.columns == awkward.columns and kept.count() == 13
    assert toxicity.score(nothing, toxicity.train(nothing, labels.limit(0))).count() == 0


# 6 media


def test_containers_round_trip():
    for body in (b"", b"a", bytes(range(256)) * 3, "é\x00".encode() * 1_000, b"BM" * 40, b"RIFF\x89PNG\r\n\x1a\nP5 1 1 1 GIF89a"):
        payload = media.pad(body)
        assert len(payload) % 64 == 0 and payload
        for kind in media.KINDS:
            data = media.encode(payload, kind)
            found = media.sniff(data)
            assert [(x.kind, x.offset, x.size) for x in found] == [(kind, 0, len(data))]
            assert media.decode(data, kind) == payload


def test_sniffer_rejects_damage_and_carves(spark):
    wav, png = (media.encode(media.pad(b"sound" * 30), k) for k in ("wav", "png"))
    gif = b"GIF89a\x01\x00\x01\x00\x80\x00\x00" + b"\0" * 6 + b"\x2c" + b"\0" * 8 + b"\x00\x02\x02\x44\x01\x00\x3b"
    jpeg = b"\xff\xd8\xff\xe0\x00\x04ab\xff\xc0\x00\x0b\x08\x00\x02\x00\x03\x01\x01\x11\x00\xff\xda\x00\x08\x01\x01\x00\x00\x3f\x00\x12\xff\x00\x34\xff\xd9"
    pgm = b"P5\n2 3\n255\nabcdef"
    kinds = [(x.kind, x.offset) for x in media.sniff(b"junk" + wav + b"BM??" + gif + jpeg + pgm + png[:-5])]
    assert kinds == [("wav", 4), ("gif", 8 + len(wav)), ("jpeg", 8 + len(wav) + len(gif)), ("pgm", 8 + len(wav) + len(gif) + len(jpeg))]
    broken = bytearray(png)
    broken[-20] ^= 1
    assert not media.sniff(bytes(broken)) and not media.sniff(wav[:-1]) and not media.sniff(b"") and not media.sniff(None)
    df = spark.createDataFrame([(1, bytearray(b"xx" + wav), "png"), (2, bytearray(png), "png"), (3, None, None), (4, bytearray(b"text"), "wav")], "id int, media binary, said string")
    seen = media.sniff_column(df, declared="said")
    rows = {r.id: (r.media_type, r.type_corrected) for r in seen.collect()}
    assert rows == {1: ("wav", True), 2: ("png", False), 3: (None, False), 4: (None, False)}
    assert {r.id: bytes(r.carved) for r in media.carve(seen).collect()} == {1: wav, 2: png}
    clashing = media.sniff_column(df.withColumn("found", df.id).withColumn("c1", df.id), declared="said")
    assert clashing.columns == ["id", "media", "said", "c1", "media_type", "type_corrected", "found"]
    assert {r.id: len(r.found) for r in clashing.collect()} == {1: 1, 2: 1, 3: 0, 4: 0}
    assert media.sniff_column(df.limit(0)).count() == 0


def test_stored_media_are_carved(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    rows = media.features(media.store(docs)).collect()
    inside = [r for r in rows if f"@{len(media.ENVELOPE)}+" in r.feature]
    assert len(rows) > 2 * len(inside) > 0 and all("@0+" in r.feature for r in rows if r not in inside)
    texts = {r.doc_id: hashlib.sha256(media.pad((r.text or "").encode())).hexdigest() for r in docs.collect()}
    assert {r.doc_id: r.payload_sha256 for r in rows} == texts and len({r.type_corrected for r in rows}) == 2


def test_media_of_awkward_rows(awkward, nothing):
    rows = media.features(media.store(awkward)).collect()
    assert len(rows) == 13
    want = Counter()
    for r in awkward.collect():
        payload = media.pad((r.text or "").encode())
        want[(r.doc_id, len((r.text or "").encode()), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-64:]))] += 1
    assert Counter((r.doc_id, r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) for r in rows) == want
    assert media.features(media.store(nothing)).count() == 0


# 7 mixing


def test_rakes_agree_and_meet_the_margins(spark):
    rows = [(s, g, t, 1_000 + 37 * (s * 7 + g * 3 + t)) for s in range(4) for g in range(3) for t in range(2)]
    cells = spark.createDataFrame([(f"s{s}", f"g{g}", f"t{t}", n) for s, g, t, n in rows], "source string, lang string, topic string, tokens long")
    (local, gaps), (spread, other) = mixing.calibrate(cells, fraction=0.5), mixing.calibrate(cells, fraction=0.5, max_driver_cells=0)
    local, spread = local.toPandas(), spread.toPandas()
    both = local.merge(spread, on=list(mixing.DIMS))
    assert len(both) == 24 and np.allclose(both["probability_x"], both["probability_y"], atol=1e-7)
    assert max(*gaps, *other) < 1e-6
    whole = local.merge(cells.toPandas(), on=list(mixing.DIMS))
    whole["fitted"] = whole["probability"] * whole["tokens"]
    for d in mixing.DIMS:
        due = whole.groupby(d)["tokens"].sum() ** mixing.TEMPER[d]
        got = whole.groupby(d)["fitted"].sum()
        assert np.allclose(got / got.sum(), due / due.sum(), atol=1e-6)
    assert math.isclose(whole["fitted"].sum(), whole["tokens"].sum() / 2, rel_tol=1e-6)


def test_targets_that_cannot_be_met(spark):
    """s1 holds 100 of 1,100 tokens and shall be half of 800: all of it stays, the rest comes from s0, and the gap says so."""
    cells = spark.createDataFrame([("s0", "g", "t", 1_000), ("s1", "g", "t", 100)], "source string, lang string, topic string, tokens long")
    share = lambda d, *rows: spark.createDataFrame(list(rows), f"{d} string, share double")
    targets = {"source": share("source", ("s0", 0.5), ("s1", 0.5)), "lang": share("lang", ("g", 1.0)), "topic": share("topic", ("t", 1.0))}
    for most in (10, 0):
        fitted, (target, feasible) = mixing.calibrate(cells, targets, fraction=8 / 11, max_driver_cells=most)
        got = {r.source: r.probability for r in fitted.collect()}
        assert math.isclose(got["s0"], 0.7) and math.isclose(got["s1"], 1.0)
        assert math.isclose(target, 0.5 - 1 / 8) and feasible < 1e-9
        with pytest.raises(ValueError):
            mixing.calibrate(cells, targets | {"source": share("source", ("s0", 1.0))}, max_driver_cells=most)
        zero = mixing.calibrate(cells, targets | {"source": share("source", ("s0", 1.0), ("s1", 0.0))}, max_driver_cells=most)[0]
        assert {r.source: r.probability for r in zero.collect()}["s1"] == 0


def test_budget_is_dealt_in_proportion():
    most, share = np.array([5.0, 100.0, 0.0, 50.0]), np.array([0.5, 0.3, 0.1, 0.1])
    assert np.allclose(mixing.water_fill(most, share, 45.0), [5, 30, 0, 10]) and np.allclose(mixing.water_fill(most, share, 1_000.0), most)
    assert np.allclose(mixing.water_fill(most, np.array([0.0, 1, 1, 0]), 10.0), [0, 10, 0, 0])


def test_topics_are_anchor_words(spark):
    """Of either language the words in at most a fifth of its documents, by place; a place is a topic of both."""
    rows = []
    for lang, (often, rare) in {"en": ("alpha", "charl"), "de": ("birne", "kirsche")}.items():
        for k in range(20):
            rows.append((len(rows), lang, f"{often} {often} bravo own{k}" if k < 3 else f"bravo {rare} x{k}" if k < 6 else None if k == 6 else f"rest{k}"))
    rows.append((99, None, "alpha"))
    docs = spark.createDataFrame(rows, "doc_id long, lang string, text string").selectExpr("*", "'s' source")
    found = {r.lang: list(r.words) for r in mixing.anchors(docs.select("lang", mixing.anchor_words(docs.text).alias("words")), 2, 0.2).collect()}
    assert found == {"en": ["alpha", "charl"], "de": ["birne", "kirsche"]}  # bravo stands in too many
    assert mixing.mix(docs).count() == 41
    met = docs.withColumn("words", mixing.F.lit(["alpha", "charl", "bravo"])).withColumn("met", mixing.F.filter(mixing.anchor_words(docs.text), lambda w: w.isin("alpha", "charl", "bravo")))
    got = {r.doc_id: r.t for r in met.select("doc_id", mixing.topic_of(mixing.F.col("met"), mixing.F.col("words")).alias("t")).collect()}
    assert {got[k] for k in range(3)} == {"t1"} and {got[k] for k in range(3, 6)} == {"t2"} and got[6] == got[10] == "other" and got[99] == "t1"


def test_mixture_spends_its_budget(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    rows = mixing.mix(docs).toPandas()
    assert math.isclose((rows["n_tokens"] * rows["probability"]).sum(), mixing.FRACTION * rows["n_tokens"].sum(), rel_tol=1e-6)
    spread = mixing.mix(docs, max_driver_cells=0, rounds=3).toPandas()
    local = mixing.mix(docs, rounds=3).toPandas()
    assert np.allclose(np.sort(spread["probability"]), np.sort(local["probability"]))


def test_mixing_of_awkward_rows(awkward, nothing):
    assert mixing.mix(awkward).count() == 13
    chosen = mixing.sample(awkward)
    assert chosen.columns == awkward.columns
    kept = Counter(r.doc_id for r in mixing.mix(awkward).collect() if r.kept)
    assert Counter(r.doc_id for r in chosen.collect()) == kept
    assert mixing.mix(nothing).count() == 0 and mixing.sample(nothing).count() == 0
    clashing = awkward.withColumnsRenamed({"shard": "_m_source", "slot": "k0", "band": "p", "grade": "topic"})
    assert sorted(map(str, mixing.sample(clashing, fraction=1.0).collect())) == sorted(map(str, clashing.collect()))


# 8 language model


def brute_tables(texts, order, least=1):
    codes, counts = lm_ppm._grams(texts, order)
    out = []
    for k in range(order + 1):
        short, at = np.unique(codes.astype(np.int64) & ((1 << (8 * k + 9)) - 1), return_inverse=True)
        n = np.bincount(at, counts)
        if k:
            _, of = np.unique(short >> 9, return_inverse=True)
            keep = (np.bincount(of, n) >= least)[of]
            short, n = short[keep], n[keep]
        out.append((short, n))
    return out


@pytest.mark.parametrize("least", [1, 3])
def test_trie_is_matching_with_exclusion(least):
    tables = brute_tables([b"abracadabra abra cadabra " * 3, b"the cat sat on the mat", b"", b"banana band " * 5], 3, least)
    trie, slow = lm_ppm.Trie(tables), lm_ppm.Adaptive(3)
    for k, (codes, counts) in enumerate(tables):
        for c, n in zip(codes.tolist(), counts.tolist(), strict=True):
            slow.counts.setdefault((c >> 9).to_bytes(k, "big") if k else b"", {})[c & 511] = n
    texts = [b"abra zq", b"the band", b"", b"\xff\x00x", b"mat\n\nthe cat"]
    assert np.allclose(trie.score(texts), [slow.code(t, learn=False) for t in texts], atol=1e-5)
    copies = np.append(np.ones(trie.logp.shape[1] - 1), 257 - trie.logp.shape[1] + 1)
    assert np.allclose((10 ** trie.logp.astype(float) * copies).sum(1), 1, atol=1e-6)


def test_adaptive_code_sums_to_one_and_learns(spark):
    model = lm_ppm.Adaptive(2)
    model.code(b"abababab abab")
    assert math.isclose(sum(model.probability(b"ab", s) for s in range(257)), 1, abs_tol=1e-9)
    rows = spark.createDataFrame([(1, "ab" * 200), (2, "qzjx" * 1), (3, None)], "doc_id long, text string")
    got = {r.doc_id: r.score for r in lm_ppm.adaptive_scores(rows).collect()}
    assert got[1] > -60 and math.isclose(got[3], -math.log10(257))


def check_scores(rows, scored):
    counts = Counter()
    for i, t in rows:
        if zlib.crc32(b"" if i is None else str(i).encode()) % 5 != 1:
            counts.update(lower_words(t))
            counts[b""] += 1
    total, kinds = sum(counts.values()), len(counts)
    want = []
    for i, t in rows:
        words = [*lower_words(t), b""]
        base = sum(math.log10((counts[w] + 0.5) / (total + 0.5 * (kinds + 1))) for w in words)
        want.append((-1 if i is None else i, len(words), sum(counts[w] > 0 for w in words), total, round(base, 5)))
    got = [(-1 if r.doc_id is None else r.doc_id, r.n_tokens, r.n_known, r.train_tokens, round(r.base_score, 5)) for r in scored]
    assert sorted(got) == sorted(want)


def test_scores_against_brute_force(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    for share in (lm_ppm.HEAD_SHARE, 100):
        scored = lm_ppm.score_documents(docs, head_share=share).collect()
        check_scores(rows, scored)
    texts = [(t or "").encode().translate(common.LOWER_BYTES) for i, t in rows if not lm_ppm.held_out(i)]
    trie = lm_ppm.Trie(brute_tables(texts, 2))
    small = {r.doc_id: r.score for r in lm_ppm.score_documents(docs, order=2, max_nodes=10**6).collect()}
    for i, t in rows[:40]:
        assert math.isclose(small[i], trie.score([t.encode().translate(common.LOWER_BYTES)])[0], rel_tol=1e-6)


def test_no_context_is_dropped(spark):
    texts = ["abracadabra abra", "banana band", "the cat sat on the mat", "zq", ""] * 3
    rows = [*enumerate(texts), (100, "the band zz é"), (101, "qqq")]
    slow = lm_ppm.Adaptive(lm_ppm.ORDER)
    for i, t in rows:
        if not lm_ppm.held_out(i):
            whole = b"\n" * lm_ppm.ORDER + t.encode()
            for k in range(lm_ppm.ORDER, len(whole) + 1):
                slow.update(whole[k - lm_ppm.ORDER : k], whole[k] if k < len(whole) else lm_ppm.END)
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    for most in (10**6, 40):  # of a pass; the score is that of all contexts
        for r in lm_ppm.score_documents(docs, max_nodes=most).join(docs, "doc_id").collect():
            assert math.isclose(r.score, slow.code(r.text.encode(), learn=False), rel_tol=1e-9)


@pytest.mark.parametrize("least", [1, 3])
def test_contexts_score_as_the_trie(least):
    rng = np.random.default_rng(5)
    texts = [bytes(rng.integers(97, 103, n).tolist()) for n in (400, 30, 0, 900)]
    tables = brute_tables(texts, 4, least)
    other = [*texts, b"abcz", b"zz\xc3\xa9", b"fafafaf"]
    assert np.allclose(lm_ppm.Contexts(tables).score(other), lm_ppm.Trie(tables).score(other), atol=1e-4)


def test_scores_of_awkward_rows(awkward, nothing):
    check_scores([(r.doc_id, r.text) for r in awkward.collect()], lm_ppm.score_documents(awkward).collect())
    assert lm_ppm.score_documents(nothing).count() == 0


# 9 near duplicates


def brute_components(rows, width):
    sets = []
    for _, t in rows:
        w = lower_words(t)
        sets.append({tuple(w[k : k + width]) for k in range(len(w) - width + 1)} if len(w) >= width else {tuple(w)} if w else set())
    holders, parent = {}, list(range(len(rows)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for k, s in enumerate(sets):
        common_ = Counter(j for x in s for j in holders.get(x, ()))
        for x in s:
            holders.setdefault(x, []).append(k)
        for j, n in common_.items():
            if 100 * n >= 80 * (len(s) + len(sets[j]) - n):
                parent[find(k)] = find(j)
    least = {}
    for k, (i, _) in enumerate(rows):
        if i is not None:
            least[find(k)] = min(least.get(find(k), i), i)
    return sorted((-1 if i is None else i, len(sets[k]), least.get(find(k), -1) if sets[k] else (-1 if i is None else i)) for k, (i, _) in enumerate(rows))


def components_of(docs, width=4):
    return sorted((-1 if r.doc_id is None else r.doc_id, r.n_shingles, -1 if r.component_id is None else r.component_id) for r in near_dup.near_duplicates(docs, width).collect())


def test_components_against_brute_force(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    assert components_of(docs) == brute_components([(r.doc_id, r.text) for r in docs.collect()], 4)


def test_chains_of_near_copies(spark):
    """Groups whose ends are unlike, so that stars from one pivot miss links."""
    rows = []
    for group in range(4):
        words = [f"g{group}w{k}" for k in range(120)]
        for step in range(30):
            rows.append((1_000 * group + (step * 7) % 30, " ".join(words)))
            words[(step * 11) % 110] = f"g{group}s{step}"
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    assert components_of(docs) == brute_components(rows, 4)


def test_components_of_awkward_rows(awkward, nothing):
    assert components_of(awkward) == brute_components([(r.doc_id, r.text) for r in awkward.collect()], 4)
    assert near_dup.near_duplicates(nothing).count() == 0
    kept = near_dup.stage(None, awkward, "")
    assert kept.columns == awkward.columns
    left = Counter(r.doc_id for r in kept.collect())
    assert left[None] == 2 and left[7] == 2 and left[9] == 1 and not left[10] and left[4] == left[5] == left[6] == 1


def test_stage_keeps_the_rows_that_the_operator_keeps(spark):
    """Repeated ids with unlike texts, and copies without an id."""
    prose = " ".join(f"w{k}" for k in range(30))
    rows = [(3, prose), (7, prose + " tail"), (7, "a text of its own that nobody copies at all"), (None, prose), (None, None), (9, ""), (9, None), (None, "lone words that stand here once only")]
    docs = spark.createDataFrame([(*r, k) for k, r in enumerate(rows)], "doc_id long, text string, _gone_id int")
    due = Counter(r.doc_id for r in near_dup.near_duplicates(docs.drop("_gone_id"), 5).where("kept").collect())
    kept = near_dup.stage(None, docs, "").collect()
    assert Counter(r.doc_id for r in kept) == due == Counter({3: 1, 7: 1, None: 2, 9: 2})
    assert {r._gone_id for r in kept} == {0, 2, 4, 5, 6, 7}


def test_texts_are_found_by_filter_or_join(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    rows = lambda size: sorted((r.doc_id, r.component_id, r.kept) for r in near_dup.judged(docs, bloom_bytes=size).collect())
    assert rows(0) == rows(near_dup.BLOOM_BYTES)


def test_stars_contract_long_paths(spark):
    links = spark.range(60).selectExpr("id a", "id + 1 b").union(spark.range(5).selectExpr("id + 100 a", "100L b"))
    roots = near_dup.components(links, common.Scratch(spark), "path").toPandas()
    assert set(roots.loc[roots["node"] <= 60, "root"]) == {0} and set(roots.loc[roots["node"] > 60, "root"]) == {100}


# 10 lines


def test_lines_by_both_ways(spark, awkward, nothing):
    docs = spark.createDataFrame([(k, f"own {k}\n  shared line \n\nend" if k else None, f"src{k % 7}", 1) for k in range(30)], "doc_id long, text string, source string, h1 int")
    wide = line_dedup.remove_boilerplate(docs)
    narrow = line_dedup.remove_boilerplate(docs, max_broadcast=0)
    assert wide.columns == narrow.columns == [*docs.columns, "_n_lines", "_n_removed"]
    assert sorted(map(str, wide.collect())) == sorted(map(str, narrow.collect()))
    assert {r.text for r in wide.collect()} == {None, *[f"own {k}\n" for k in range(1, 30)]}
    assert line_dedup.remove_boilerplate(awkward).count() == 13
    assert line_dedup.remove_boilerplate(nothing).count() == 0
    assert line_dedup.remove_boilerplate(nothing, max_broadcast=-1).count() == 0
    staged = line_dedup.stage(None, docs.withColumn("n_chars", docs.doc_id), "")
    assert {r.n_chars for r in staged.where("doc_id = 12").collect()} == {len("own 12\n")}


def test_lines_of_clashing_columns(spark):
    docs = spark.createDataFrame([(k, f"shared\nown {k}", f"s{k}", 1, "x") for k in range(6)], "doc_id long, text string, source string, _n_lines int, n_removed string")
    for most in (line_dedup.MAX_BROADCAST, 0):
        out = line_dedup.remove_boilerplate(docs, max_broadcast=most)
        assert out.columns == ["doc_id", "text", "source", "n_removed", "_n_lines", "_n_removed"]
        assert {(r.n_removed, r._n_lines, r._n_removed, r.text) for r in out.collect()} == {("x", 2, 1, f"own {k}") for k in range(6)}
    assert line_dedup.stage(None, docs, "").columns == docs.columns


def test_a_site_counts_once_for_a_line(spark):
    docs = spark.createDataFrame([(k, "again\nagain\nagain", f"s{k % 4}") for k in range(40)], "doc_id long, text string, source string")
    assert {r._n_removed for r in line_dedup.remove_boilerplate(docs).collect()} == {0}
    assert {r._n_removed for r in line_dedup.remove_boilerplate(docs, 4).collect()} == {3}


def test_near_threshold_lines_are_counted_exactly(spark):
    rows = [(k, f"line {n}", f"site{k}") for n in range(1, 41) for k in range(n)]
    spread = line_dedup.line_sites(spark.createDataFrame(rows, "doc_id long, text string, source string"))
    for sites in (2, 5, 20, 33):
        assert line_dedup.boilerplate(spread, sites, lg_k=4).count() == 41 - sites



def test_grams_are_merged_in_little_memory():
    import tracemalloc

    from fragrank.llm import lm_ppm

    draw, n = np.random.default_rng(4), 200_000
    codes = [np.unique(draw.integers(0, 2**40, n).astype(np.uint64) >> np.uint64(20)) for _ in range(4)]
    tables = [(c, draw.integers(1, 9, len(c))) for c in codes]
    found, at = np.unique(np.concatenate(codes), return_inverse=True)
    due = np.bincount(at, np.concatenate([t[1] for t in tables])).astype(np.int64)
    size = sum(map(len, codes))
    tracemalloc.start()
    got = lm_ppm._merged(tables)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert np.array_equal(got[0], found) and np.array_equal(got[1], due) and not tables
    assert peak < 44 * size
    empty = lm_ppm._merged([(np.zeros(0, np.uint64), np.zeros(0, np.int64))])
    assert len(empty[0]) == len(empty[1]) == 0

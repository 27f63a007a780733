"""Every corpus operator against brute force, on edge cases, empty tables and clashing columns."""

import hashlib
import zlib

import duckdb
import numpy as np
import pytest

from rulediv.llm import fingerprints, language, media, minhash, mixing, packing, quality, repeats, token_counts, toxicity
from tests.llm.conftest import prose

P = pytest.importorskip("rulediv._tokenizer_assets")


def rows(df):
    return [r.asDict() for r in df.collect()]


def by_id(df):
    return {r["doc_id"]: r for r in rows(df)}


def test_media_round_trip(edge, edge_rows, empty, clashing):
    got = rows(media.media_columns(clashing))
    assert len(got) == len(edge_rows)
    found = {r["doc_id"]: r for r in got}
    for doc_id, text, *_ in edge_rows:
        payload = media.padded((text or "").encode())
        r = found[doc_id]
        assert r["n_bytes"] == len((text or "").encode()) and r["payload_bytes"] == len(payload) == r["width"] * r["height"]
        assert r["payload_sha256"] == hashlib.sha256(payload).hexdigest() and r["tail_crc32"] == zlib.crc32(payload[-32:])
        assert r["media_sha256"] == hashlib.sha256(media.encode(payload)).hexdigest()
    assert found[1]["feature"] == found[2]["feature"]
    assert rows(media.media_columns(empty)) == []


def test_media_members_are_a_tar(spark, edge, tmp_path):
    import tarfile

    manifest = rows(media.write_shards(edge.coalesce(1), f"file://{tmp_path}"))
    shard = next(tmp_path.glob("*.tar"))
    with tarfile.open(shard) as t:
        members = {m.name: t.extractfile(m).read() for m in t.getmembers()}
    raw = shard.read_bytes()
    assert len(members) == len({r["digest"] for r in manifest})
    for r in manifest:
        image = raw[r["offset"] : r["offset"] + r["length"]]
        assert members[r["digest"] + ".png"] == image and hashlib.sha256(image).hexdigest() == r["digest"]
    wrong = edge.sparkSession.createDataFrame([{**r, "digest": "0" * 64, "width": 0, "height": 0, "bit_depth": 8} for r in manifest if r["doc_id"] == 1])
    with pytest.raises(Exception, match="the stored bytes of 000"):
        rows(media.read_payloads(wrong, f"file://{tmp_path}"))


def brute_cuts(docs):
    """(doc_id, bytes, mark of each byte that goes) of every row."""
    first = {}
    for i, t in sorted((d for d in docs if d[0] is not None), key=lambda d: d[0]):
        b = (t or "").encode()
        for j in range(len(b) - 49):
            first.setdefault(b[j : j + 50], i)
    out = []
    for i, t in docs:
        b = (t or "").encode()
        m = bytearray(len(b))
        if i is not None:
            for j in range(len(b) - 49):
                if first[b[j : j + 50]] < i:
                    m[j : j + 50] = b"\1" * 50
        out.append((i, b, m))
    return out


def brute_repeats(docs):
    out = []
    for i, b, m in brute_cuts(docs):
        kept = bytes(x for x, k in zip(b, m) if not k)
        spans = sum(1 for j in range(len(m)) if m[j] and (j == 0 or not m[j - 1]))
        out.append((i, len(b), sum(m), spans, hashlib.sha256(kept).hexdigest()))
    return sorted(out, key=str)


def test_sql_of_repeats_equals_brute_force(edge_rows):
    import pandas as pd

    short = [(i, t if t is None or len(t) < 50_000 else t[:5_000]) for i, t, *_ in edge_rows] + [(20 + i, prose(40 + i, 30) + prose(5, 60) + "é" * i) for i in range(12)]
    documents = pd.DataFrame(short, columns=["doc_id", "text"]).astype({"doc_id": "Int64"})  # noqa: F841
    assert sorted((tuple(r) for r in duckdb.sql(repeats.REPEATS_SQL).fetchall()), key=str) == brute_repeats(short)


@pytest.mark.parametrize("block,hot", [(1 << 22, 512), (3000, 512), (3000, 2)])
def test_repeats_equal_brute_force(spark, edge, edge_rows, clashing, empty, monkeypatch, block, hot):
    monkeypatch.setattr(repeats, "BLOCK_BYTES", block)
    monkeypatch.setattr(repeats, "BUCKET_BYTES", block)
    monkeypatch.setattr(repeats, "HOT_BLOCKS", hot)
    short = [(i, t if t is None or len(t) < 50_000 else t[:20_000]) for i, t, *_ in edge_rows] + [(20 + i, prose(40 + i, 30) + prose(5, 60) + "z" * i) for i in range(12)]
    docs = spark.createDataFrame(short, "doc_id long, text string").repartition(4)
    got = sorted(((r["doc_id"], r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in rows(repeats.dedup_repeats(docs))), key=str)
    assert got == brute_repeats(short)
    if hot == 2:
        assert rows(repeats.dedup_repeats(empty)) == []
        left = rows(repeats.keep_rest(clashing))
        assert set(left[0]) == set(clashing.columns)
        assert {r["doc_id"] for r in left} >= {1, 3, 4, 5, 6, None} and 2 not in {r["doc_id"] for r in left}


def test_interval_tree_gives_maximal_repeats():
    texts = [b"xxABCDEFGHyy", b"zABCDEFGHq", b"ABCDEFGHABCD", b"BCDEFGHy"]
    got = dict(repeats.maximal_repeats(texts, 4))
    want = {}
    for t in texts:
        for i in range(len(t)):
            for j in range(i + 4, len(t) + 1):
                s = t[i:j]
                where = [(k, p) for k, u in enumerate(texts) for p in range(len(u)) if u.startswith(s, p)]
                before = {texts[k][p - 1] if p else (k,) for k, p in where}
                after = {texts[k][p + len(s)] if p + len(s) < len(texts[k]) else (k,) for k, p in where}
                if len(where) > 1 and len(before) > 1 and len(after) > 1:
                    want[s] = where
    assert got == want


def test_toxicity(spark, edge, empty, clashing):
    texts = [prose(i, 60) + (" vileword nastyterm " + prose(900 + i, 30) + " nastyterm vileword" if i % 4 == 0 else "") for i in range(600)]
    docs = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i % 4 == 0)) for i in range(600)] + [(None, 1), (3, None)], "doc_id long, toxic int")
    got = by_id(toxicity.score_toxicity(docs, labels))
    held = [i for i in range(600) if zlib.crc32(str(i).encode()) % 5 == 0]
    assert {i for i in got if got[i]["held_out"]} == set(held)
    assert np.mean([got[i]["predicted"] == int(i % 4 == 0) for i in held]) > 0.97
    out = rows(toxicity.score_toxicity(clashing, labels))
    assert len(out) == 14 and all(0 <= r["score"] <= 1 for r in out)
    assert rows(toxicity.score_toxicity(empty, labels)) == []
    assert len(rows(toxicity.score_toxicity(edge, labels.limit(0)))) == 14


def test_toxicity_scores_equal_a_plain_recomputation():
    """Dictionaries are zstandard's own, and a score is what their compressed lengths say."""
    import zstandard as z

    texts = [prose(i, 80) + (" vileword nastyterm " + prose(900 + i, 10) + " foulphrase vileword" if i % 3 == 0 else "") for i in range(300)]
    model = toxicity.train(texts, [int(i % 3 == 0) for i in range(300)])
    assert model.toxic.startswith(model.ordinary[:1000]) and z.ZstdCompressionDict(model.ordinary[:20_000]).dict_id() and any(w in model.toxic and w not in model.ordinary for w in (b"vilew", b"lewor", b"nasty", b"styte", b"foulp", b"lphra"))
    params = z.ZstdCompressionParameters.from_level(6, format=z.FORMAT_ZSTD1_MAGICLESS, write_content_size=False, write_checksum=False, write_dict_id=False, min_match=5)
    size = lambda d, w: len(z.ZstdCompressor(dict_data=z.ZstdCompressionDict(d, dict_type=z.DICT_TYPE_RAWCONTENT), compression_params=params).compress(w))
    for text in (texts[0], texts[1], "", "vileword " * 40):
        words = text.lower().encode().split()
        cut = [b" " + b" ".join(words[i : i + 8]) + b" " for i in range(0, max(1, len(words)), 8)]
        far = np.array([size(model.ordinary, model.ordinary[:96] + w) - size(model.toxic, model.ordinary[:96] + w) for w in cut])
        shares = np.array([(far >= t).mean() for t in toxicity.THRESHOLDS])
        x = np.concatenate([shares, shares**0.5, np.log1p(shares * len(far)), [(far <= -t).mean() for t in (1, 2, 3, 4)], [np.log1p(len(far)), max(0, far.max()), far.mean(), far.sum() / len(far) ** 0.5]])
        want = 1 / (1 + np.exp(-(((x - model.center) / model.scale) @ model.weights[:-1] + model.weights[-1])))
        assert model.score([text])[0] == pytest.approx(want)
    assert model.score([texts[0]])[0] > 0.5 > model.score([texts[1]])[0]


def test_toxicity_of_long_texts_and_repeated_training_ids(spark, edge):
    texts = [(i, prose(i, 60) + (" vileword nastyterm vileword" if i % 4 == 0 else "")) for i in range(200)]
    long = "longtoken" * 30_000
    docs = spark.createDataFrame(texts + texts + [(1000, long), (1001, long + " " + prose(1, 50_000))], "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i % 4 == 0)) for i in range(200)] + [(1000, 1), (4, 0)], "doc_id long, toxic int")
    got = rows(toxicity.score_toxicity(docs, labels))
    assert len(got) == 402
    seen = {}
    for r in got:
        assert seen.setdefault(r["doc_id"], r["score"]) == r["score"]


def test_near_duplicates_equal_sql(spark, edge, edge_rows, empty, clashing):
    base = prose(50, 150).split()
    more = [(100 + i, " ".join(base[:k] + [f"new{i}"] + base[k + 1 :]), None, None, None) for i, k in enumerate((0, 40, 80, 120, 149))]
    chain = prose(51, 100).split()
    more += [(200 + i, " ".join([f"c{j}" for j in range(i * 4)] + chain[i * 4 :]), None, None, None) for i in range(6)]
    docs = [r for r in edge_rows if r[0] is not None] + more
    distinct = {r[0]: r for r in docs}
    got = sorted(((r["doc_id"], r["n_shingles"], r["component_id"], r["kept"]) for r in rows(minhash.near_duplicates(spark.createDataFrame(list(distinct.values()), edge.schema)))))
    import pandas as pd

    documents = pd.DataFrame(list(distinct.values()), columns=edge.columns)  # noqa: F841
    want = sorted(tuple(r) for r in duckdb.sql(minhash.NEAR_SQL).fetchall())
    assert got == want
    assert rows(minhash.near_duplicates(empty)) == []
    out = rows(minhash.near_duplicates(clashing))
    assert len(out) == 14 and all(r["kept"] for r in out if r["doc_id"] in (None, 3, 4, 5))
    kept = rows(minhash.keep_one_of_each(clashing))
    assert sorted(r["doc_id"] or 0 for r in kept if r["doc_id"] in (1, 2, 9, 10)) == [1, 9]


def test_signature_keys_meet_within_the_distance():
    rng = np.random.default_rng(0)
    for threshold, places in ((85, 48), (80, 48), (70, None)):
        scheme = minhash.Scheme.of(threshold)
        assert places in (None, scheme.places)
        places = scheme.places
        sigs = rng.integers(0, 1 << 16, (300, places)).astype(np.uint16)
        near = sigs.copy()
        for row in near:
            row[rng.permutation(places)[: scheme.errors]] ^= 1
        a, b = minhash.chunk_keys(sigs, scheme), minhash.chunk_keys(near, scheme)
        assert (a == b).any(axis=1).all()


def brute_components(texts, threshold):
    sets = []
    for t in texts:
        w = (t or "").lower().split()
        sets.append(set(zip(*(w[j:] for j in range(5)))) if len(w) >= 5 else {tuple(w)} - {()})
    label = list(range(len(texts)))
    def root(i):
        while label[i] != i:
            i = label[i]
        return i
    for i in range(len(texts)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if both and 100 * both >= threshold * (len(sets[i]) + len(sets[j]) - both):
                a, b = sorted((root(i), root(j)))
                label[b] = a
    return [root(i) for i in range(len(texts))]


@pytest.mark.parametrize("threshold,hot,most", [(85, 64, 0), (80, 2, 0), (80, 64, 8)])
def test_texts_around_the_threshold_and_of_a_template(spark, monkeypatch, threshold, hot, most):
    """Chains of edits from 100 % down, and texts that share a template but are not linked; `most` sends centers by rare shingles, `hot` those through blocks."""
    monkeypatch.setattr(minhash, "HOT", hot)
    monkeypatch.setattr(minhash, "MOST_BLOCKS", most)
    monkeypatch.setattr(minhash, "BLOCK", 16)
    rng, texts = np.random.default_rng(3), []
    for family in range(12):
        words = [f"f{family}w{j}" for j in range(160)]
        for edits in range(9):
            own = list(words)
            for at in rng.permutation(160)[:edits]:
                own[at] = f"e{rng.integers(1 << 30)}"
            texts.append(" ".join(own))
    template = [f"t{j}" for j in range(300)]
    for i in range(60):
        own = list(template)
        for at in rng.permutation(300)[:22]:
            own[at] = f"u{i}x{at}"
        texts.append(" ".join(own))
        texts.append(" ".join(own[: 270 + i % 5]))
    want = brute_components(texts, threshold)
    got = rows(minhash.near_duplicates(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(4), threshold))
    assert {r["doc_id"]: r["component_id"] for r in got} == dict(enumerate(want))
    assert 20 < len(set(want)) < len(texts)


def test_token_counts(edge, edge_rows, empty, clashing):
    import sentencepiece

    path = P.path("piece_bpe_32k.model")
    model = sentencepiece.SentencePieceProcessor(model_file=path)
    got = rows(token_counts.count_tokens(clashing, path))
    assert sorted((r["n_bytes"], r["n_tokens"]) for r in got) == sorted((len((t or "").encode()), len(model.encode(t or ""))) for _, t, *_ in edge_rows)
    text = "a  b c▁ d e </s> " * 4000 + "x" * 50_000
    assert sum(len(model.encode(p)) for p in token_counts.split_safely(text, 500)) == len(model.encode(text))
    assert rows(token_counts.count_tokens(empty, path)) == []


def test_packing(edge, edge_rows, empty, clashing):
    from tokenizers import Tokenizer

    path = P.path("word_bpe_49k.json")
    model = Tokenizer.from_file(path)
    got = rows(packing.pack(clashing, path, with_ids=True))
    assert sorted(r["sequence_id"] for r in got) == list(range(len(got)))
    docs = {}
    for r in got:
        assert r["length"] & (r["length"] - 1) == 0 and r["length"] <= 2048 and r["offset"] == 0
        assert zlib.crc32(np.array(r["ids"], "<u4").tobytes()) == r["ids_crc32"]
        docs.setdefault(r["doc_id"], []).append(r)
    for doc_id, text, *_ in edge_rows:
        if doc_id != 2:  # a repeated row is packed twice
            pieces = sorted(docs[doc_id], key=lambda r: r["start"])
            assert [i for p in pieces for i in p["ids"]] == [*model.encode(text or "", add_special_tokens=False).ids, 1]
    order = sorted(got, key=lambda r: r["sequence_id"])
    assert [r["length"] for r in order] == sorted((r["length"] for r in got), reverse=True)
    assert rows(packing.pack(empty, path)) == []


def test_word_ids_equal_the_tokenizer():
    path = P.path("word_bpe_49k.json")
    ids = packing.WordIds(path)
    texts = ["a,b. c., d.e. 'tis don't. it's, <|endoftext|>. É.,foo. 12. a1.", "", " . , a", "Σας ΣΑΣ. ﬁ x y ź.", prose(9, 500)]
    want = [e.ids for e in ids.model.encode_batch(texts, add_special_tokens=False)]
    assert [x.tolist() for x in ids.encode([t.encode() for t in texts])] == want
    assert [x.tolist() for x in ids.encode([t.encode() for t in texts])] == want


def test_mixing(spark, edge, edge_rows, empty, clashing):
    got = rows(mixing.mix(clashing))
    assert len(got) == len(edge_rows)
    import pandas as pd

    documents = pd.DataFrame(edge_rows, columns=edge.columns).astype({"doc_id": "Int64"})  # noqa: F841
    want = duckdb.sql(mixing.MIX_SQL).fetchall()
    key = lambda r: str(tuple(-1 if x is None else x for x in r))
    assert sorted(((r["doc_id"], r["size"], r["source_size"], r["target"], r["taken"]) for r in got), key=key) == sorted(want, key=key)
    assert rows(mixing.mix(empty)) == []
    taken = rows(mixing.take_mix(clashing))
    assert sum(len((r["text"] or "").split()) for r in taken) == sum(r["taken"] for r in got) and set(taken[0]) == set(clashing.columns)


@pytest.mark.parametrize("sizes", [[10, 10, 10, 10], [1000, 1, 1, 1, 1, 1], [5, 50, 500, 5000], [7]])
def test_water_filling_equals_rounds(spark, sizes):
    names = [f"s{i}" for i in range(len(sizes) - 1)] + [None]
    got = {r["source"]: r["target"] for r in rows(mixing.water_fill(spark.createDataFrame(list(zip(names, sizes)), "source string, source_size long")))}
    weights = [mixing.WEIGHTS[i % 3] for i in range(len(sizes))]
    target, full, left = [0.0] * len(sizes), set(), 1.5 * sum(sizes)
    while True:
        open_ = [i for i in range(len(sizes)) if i not in full]
        level = (left - sum(2.0 * sizes[i] for i in full)) / max(1, sum(weights[i] for i in open_)) if open_ else 0
        over = [i for i in open_ if level * weights[i] > 2 * sizes[i]]
        if not over:
            break
        full |= set(over)
    target = [2.0 * sizes[i] if i in full else level * weights[i] for i in range(len(sizes))]
    assert [got[n] for n in names] == pytest.approx(target)


def test_quality(spark, edge, empty, clashing):
    good = [(i, ". ".join(prose(i * 7 + j, 12).capitalize() for j in range(8)) + ".") for i in range(300)]
    bad = [(1000 + i, " ".join([prose(i, 1)] * 80)) for i in range(20)] + [(2000 + i, prose(i, 60).upper().replace(" ", "$$$ ")) for i in range(20)]
    got = by_id(quality.classify_quality(spark.createDataFrame(good + bad, "doc_id long, text string")))
    assert np.mean([got[i]["kept"] for i, _ in good]) > 0.98 and np.mean([got[i]["kept"] for i, _ in bad]) < 0.1
    assert len(rows(quality.classify_quality(clashing))) == 14
    assert rows(quality.classify_quality(empty)) == []


def test_label_model_recovers_accuracies():
    rng = np.random.default_rng(0)
    truth = rng.random(20_000) < 0.7
    rates = np.array([0.95, 0.85, 0.75, 0.9])
    votes = np.where(rng.random((20_000, 4)) < rates, truth[:, None], ~truth[:, None]).astype(int)
    patterns, counts = np.unique(votes, axis=0, return_counts=True)
    model = quality.estimate(patterns, counts)
    assert model.prior == pytest.approx(0.7, abs=0.03) and np.allclose(model.accuracies(), rates, atol=0.03)


def test_fingerprints(spark, edge, edge_rows, empty, clashing):
    docs = [(i * 3, prose(i, 80).replace(" pi", ".\npi") if i != 5 else None) for i in range(60)] + [(400, ""), (401, "äöü\nb"), (402, "b\näöü")]
    got = by_id(fingerprints.fingerprint_documents(spark.createDataFrame(docs, "doc_id long, text string").repartition(5)))
    texts = [t or "" for _, t in docs]
    for k, (i, _) in enumerate(docs):
        text, after, half = texts[k], texts[(k + 1) % len(docs)], len(texts[k]) // 2
        edited = text[: len(text) - half] + after[:half]
        assert got[i]["n_chars"] == len(text) and got[i]["edited_sha256"] == hashlib.sha256(edited.encode()).hexdigest()
    assert got[15]["fingerprint"] == got[400]["fingerprint"] and got[401]["fingerprint"] == got[402]["fingerprint"]
    assert len({g["fingerprint"] for g in got.values()}) == len(set(texts)) - 1
    assert all(0 <= g["near_edited"] <= 1 and 0 <= g["near_next"] <= 1 for g in got.values())
    out = rows(fingerprints.fingerprint_documents(clashing))
    assert len(out) == len(edge_rows) and len({r["fingerprint"] for r in out if r["doc_id"] in (1, 2)}) == 1
    assert rows(fingerprints.fingerprint_documents(empty)) == []


def test_fingerprints_insert_and_delete(spark):
    from pyspark.sql import functions as F

    df = spark.createDataFrame([("a\nb\nc", "c\na", "b")], "whole string, part string, rest string").select(fingerprints.line_sums("whole").alias("w"), fingerprints.line_sums("part").alias("p"), fingerprints.line_sums("rest").alias("r"))
    x = df.select((fingerprints.combine("p", "r") == F.col("w")).alias("ins"), (fingerprints.combine("w", "r", -1) == F.col("p")).alias("del")).first()
    assert x["ins"] and x["del"]


def test_whole_fingerprints_insert_and_delete(spark):
    from pyspark.sql import functions as F

    whole, part, rest = "One. Two two!\n\nThree? Four.\nFive", "Five\nOne. Two two!", "\nThree? Four."
    df = spark.createDataFrame([(1, whole), (2, part), (3, rest)], "doc_id long, text string")
    fp = {r["doc_id"]: r["fingerprint"] for r in fingerprints.fingerprint_documents(df).collect()}
    row = spark.createDataFrame([(fp[2], rest, fp[1], part)], "a string, b string, c string, d string")
    got = row.select(fingerprints.inserted("a", "b").alias("i"), fingerprints.deleted("c", "b").alias("d"), fingerprints.deleted("c", "d").alias("e")).first()
    assert (got["i"], got["d"], got["e"]) == (fp[1], fp[2], fp[3])


def brute_likeness(a, b):
    """Cosine of the multisets of sentences."""
    import math
    import re
    from collections import Counter

    x, y = (Counter(p for line in t.split("\n") for p in re.split(r"[.!?]+\s*", line) if p) for t in (a, b))
    dot = sum(x[k] * y[k] for k in x)
    return 1.0 if x == y else dot / math.sqrt(sum(v * v for v in x.values()) * sum(v * v for v in y.values())) if x and y else 0.0


def test_likeness_is_near_the_cosine_of_sentences(spark):
    texts = [". ".join(prose(i // 3 * 31 + (j if j < 8 else 100 * i + j), 6) for j in range(12 + i % 3)) for i in range(40)]
    got = by_id(fingerprints.fingerprint_documents(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")))
    for i, t in enumerate(texts):
        after = texts[(i + 1) % 40]
        edited = t[: len(t) - len(t) // 2] + after[: len(t) // 2]
        assert abs(got[i]["near_next"] - brute_likeness(t, after)) < 0.35 and abs(got[i]["near_edited"] - brute_likeness(t, edited)) < 0.35
    # 126 signs: the error is 1 / sqrt(126) or so.
    errors = [got[i]["near_next"] - max(0, brute_likeness(texts[i], texts[(i + 1) % 40])) for i in range(40)]
    assert np.mean(np.abs(errors)) < 0.12


@pytest.mark.parametrize("per_bucket", [3, 512])
def test_next_documents_of_outlying_repeated_and_missing_ids(spark, monkeypatch, per_bucket):
    """One id at 2^60 among small ones, many rows without an id, repeated ids: no bucket takes the rest, and each row has its own successor."""
    monkeypatch.setattr(fingerprints, "ROWS_PER_BUCKET", per_bucket)
    docs = [(i, f"text {i}") for i in range(300)] + [(1 << 60, "far"), (-(1 << 62), "low")] + [(None, f"none {i}") for i in range(50)] + [(7, "again"), (7, "zz")]
    df = spark.createDataFrame(docs, "doc_id long, text string").repartition(4)
    sizes = [r["n"] for r in fingerprints._placed(df).groupBy("bucket").count().withColumnRenamed("count", "n").collect()]
    assert max(sizes) <= (12 if per_bucket == 3 else 400)
    ordered = sorted((d for d in docs if d[0] is not None))
    want = []
    for k, (i, text) in enumerate(ordered):
        half = len(text) // 2
        want.append((i, hashlib.sha256((text[: len(text) - half] + ordered[(k + 1) % len(ordered)][1][:half]).encode()).hexdigest()))
    want += [(None, hashlib.sha256(t[: len(t) - len(t) // 2].encode()).hexdigest()) for i, t in docs if i is None]
    got = [(r["doc_id"], r["edited_sha256"]) for r in rows(fingerprints.fingerprint_documents(df))]
    assert sorted(got, key=str) == sorted(want, key=str)


def test_next_documents_over_many_buckets(spark, monkeypatch):
    monkeypatch.setattr(fingerprints, "ROWS_PER_BUCKET", 3)
    docs = [(i * i * 1_000_003 - 5_000, f"text {i}\nline {i % 3}") for i in range(40)]
    got = by_id(fingerprints.fingerprint_documents(spark.createDataFrame(docs, "doc_id long, text string")))
    for k, (i, text) in enumerate(docs):
        after, half = docs[(k + 1) % len(docs)][1], len(text) // 2
        assert got[i]["edited_sha256"] == hashlib.sha256((text[: len(text) - half] + after[:half]).encode()).hexdigest()


def test_language(spark, edge, empty, clashing):
    stock = {"en": "the cat and the dog with that thing", "fr": "le chat et la chienne avec cette chose", "de": "der hund und die katze mit dem ding"}
    rng = np.random.default_rng(0)
    docs = [(i, " ".join(rng.choice(stock[l].split(), 30)), l if i % 7 else None) for i, l in enumerate(rng.choice(list(stock), 400))]
    truth = {i: next(l for l in stock if set(t.split()) <= set(stock[l].split())) for i, t, _ in docs}
    got = by_id(language.predict_language(spark.createDataFrame([*docs, (9001, None, "en"), (9002, "12 !?", "en")], "doc_id long, text string, lang string")))
    held = [i for i in truth if got[i]["held_out"]]
    assert held and all(got[i]["lang_pred"] == truth[i] for i in truth) and got[9001]["lang_pred"] == got[9002]["lang_pred"] == "und"
    assert all((zlib.crc32(str(i).encode()) % 4 == 2) == got[i]["held_out"] for i in truth)
    out = rows(language.predict_language(clashing))
    assert len(out) == 14 and {r["lang_pred"] for r in out if r["doc_id"] in (3, 4, 5)} == {"und"}
    assert rows(language.predict_language(empty)) == []
    kept = rows(language.keep_identified(clashing))
    assert {3, 4, 5} & {r["doc_id"] for r in kept} == set()

"""The training-data operators against plain versions, round trips and held-out accuracy, and their defined edge cases."""

import random
import re
import zlib

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from webcorpus.llm import ann, byte_bpe, langid, licenses, neardup, packing, pii, quality, queries, secret_scan, tiff

SMALL = "/root/testdata/sf0.001"
LONG = "word number %d is here. "
ODD = [None, "", " ", "x", "same text of six words here", "same text of six words here", "é中🎉 ́", "A" * 5000, "".join(LONG % i for i in range(4000))]


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, empty and very long texts, repeated rows, and columns whose names clash with the operators' own."""
    rows = [(i, t, "x", 1, "y", 2.0) for i, t in enumerate(ODD)] + [(None, "no id here at all", None, None, None, None)]
    return spark.createDataFrame(rows, "doc_id long, text string, _id string, score int, spans string, _text double")


def digests(df):
    return sorted(map(str, df.collect()))


EVERY = {
    "pii": lambda d: pii.personal_digest(d, pii.Tagger.new(1)),
    "licenses": licenses.scan_licenses,
    "packing": lambda d: packing.pack(d, queries.vocabulary("word_bpe_49k.json")),
    "tiff": tiff.media_digest,
    "neardup": neardup.near_duplicates,
    "quality": lambda d: quality.score_quality(d, quality.fit([], np.zeros(0, np.float32))),
    "secrets": secret_scan.secret_digest,
    "language": lambda d: langid.identify(d, langid.fit(["the cat", "der hund"], ["en", "de"])),
    "bpe": lambda d: byte_bpe.token_digest(d, queries.vocabulary("byte_bpe_multi_50k.tiktoken"), queries.splitting_pattern()),
}


@pytest.mark.parametrize("name", EVERY)
def test_odd_rows_and_empty_tables(odd, name):
    rows = EVERY[name](odd).collect()
    assert {r["doc_id"] for r in rows} == {*range(len(ODD)), None}
    if name != "packing":
        assert len(rows) == len(ODD) + 1
    by = {r["doc_id"]: [r[c] for c in r.__fields__ if c not in ("doc_id", "component_id", "kept", "start", "offset", "sequence_id")] for r in rows}
    if name != "packing":
        assert by[4] == by[5]
        assert by[0] == by[1]  # null reads as empty
    assert EVERY[name](odd.limit(0)).collect() == []


def test_base_spans_equal_the_plain_expressions():
    plain = [r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", r"[0-9]([\x20-]?[0-9])+", r"\+[0-9][\x20().0-9-]+[0-9]"]
    rng = random.Random(0)
    for _ in range(5000):
        text = "".join(rng.choice("a1.@+- (9)5:b.4@") for _ in range(rng.randint(0, 60)))
        want = []
        for kind, p in enumerate(plain):
            for m in re.finditer(p, text):
                digits = re.sub("[^0-9]", "", m[0])
                ok = (True, kind == 1 and all(int(x) <= 255 for x in m[0].split(".")), 13 <= len(digits) <= 19 and pii.luhn(digits), 9 <= len(digits) <= 15)[kind]
                want += [(kind, *m.span())] if ok else []
        assert pii.base_spans(text) == want


def test_tagger_gradients_windows_and_schedule():
    net = pii.Tagger([p.astype(np.float64) for p in pii.Tagger.new(3).w])
    x, y = pii.training_windows(3, random.Random(0))
    _, grads = net.loss_and_grads(x, y)
    for k in range(6):
        at = (0, int(x[0, 3]), 5) if k == 0 else tuple(0 for _ in net.w[k].shape)
        keep = net.w[k][at]
        net.w[k][at] = keep + 1e-3
        up = net.loss_and_grads(x, y)[0]
        net.w[k][at] = keep - 1e-3
        down = net.loss_and_grads(x, y)[0]
        net.w[k][at] = keep
        assert (up - down) / 2e-3 == pytest.approx(grads[k][at], rel=1e-2, abs=1e-3)
    trained = pii.train_tagger(steps=40)
    texts = [pii.labelled_text(random.Random(i), 300)[0] for i in range(20)] + ["no digits at all " * 50]
    assert pii.tagged_spans(texts, trained) == pii.tagged_spans(texts, trained, everywhere=True)
    assert pii.stretches({3, 1, 2, 7}) == [(1, 3), (7, 7)] and pii.stretches(set()) == []
    assert pii.masked("mail a@b.c now", [(0, 5, 10)]) == "mail [EMAIL] now"


def test_spans_of_any_length_and_place_are_found_whole():
    class Words(pii.Tagger):  # calls every run of characters without a blank an address
        def forward(self, x, keep=False):
            inside = ((x != pii.classes_of(" ")[0]) & (x != 0)).T
            emit = np.zeros((*inside.shape, pii.TAGS), np.float32)
            emit[..., 2] = np.where(inside, 5, -5)
            emit[..., 1] = emit[..., 2] - 1
            return emit, None

    net = Words([*pii.Tagger.new(1).w[:4], np.zeros((pii.TAGS, pii.TAGS), np.float32), np.zeros(pii.TAGS, np.float32)])
    net.w[4][0, 2] = -50  # a span begins with its own tag
    for size in (10, 30, 40, 48, 100, 150, 700):
        made = "a" * size + "(at)" + "b" * size + ".org"
        texts = [" " * (100 + k) + made + " " * 300 for k in range(0, 48, 5)] + [made]
        want = [[(0, 100 + k, 100 + k + len(made))] for k in range(0, 48, 5)] + [[(0, 0, len(made))]]
        assert pii.tagged_spans(texts, net) == want == pii.tagged_spans(texts, net, everywhere=True)


def test_tagger_decodes_spaced_forms():
    net = pii.tagger()
    spaced = "".join(random.Random(5).choice(["lorem ipsum ", "dolor sit ", "amet "]) for _ in range(60))
    texts = [spaced[:k] + " jane.doe [ at ] example [ dot ] org " + spaced for k in range(0, 200, 7)]
    got = pii.tagged_spans(texts, net)
    assert got == pii.tagged_spans(texts, net, everywhere=True)
    assert sum(any(k == 0 and "[ at ]" in t[a:b] for k, a, b in g) for g, t in zip(got, texts)) > 0.8 * len(texts)


def test_tagger_accuracy_on_new_text():
    net, hit, found, true = pii.tagger(), 0, 0, 0
    for i in range(150):
        text, spans = pii.labelled_text(random.Random(10_000 + i), 200)
        got = set(pii.tagged_spans([text], net)[0])
        hit, found, true = hit + len(got & set(spans)), found + len(got), true + len(spans)
    assert hit / found > 0.97 and hit / true > 0.9


def test_vector_search_recall_ties_and_bad_vectors(spark):
    rng = np.random.default_rng(1)
    x = rng.normal(size=(1500, 16))
    x[700:900] = x[0]
    rows = [(i, v.tolist(), "q") for i, v in enumerate(x)] + [(2000, None, "q"), (2001, [0.0] * 16, "q"), (2002, [float("nan")] * 16, "q"), (2003, [1.0] * 3, "q"), (2004, [None] * 16, "q")]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, rank string")
    got = ann.nearest(df, df.where("vec_id % 50 = 0")).collect()
    by = {}
    for r in sorted(got, key=lambda r: (r["query_id"], r["rank"])):
        by.setdefault(r["query_id"], []).append((r["vec_id"], r["score"]))
    u = x / np.linalg.norm(x, axis=1, keepdims=True)
    hits = 0
    for q, found in by.items():
        s = u @ u[q]
        s[q] = -9
        want = np.lexsort((np.arange(len(s)), -np.round(s, 12)))[:5]
        hits += len({i for i, _ in found} & set(want.tolist()))
        assert all(abs(v - s[i]) < 1e-12 for i, v in found)
    assert len(by) == 30 and hits / (5 * len(by)) >= 0.9
    assert [i for i, _ in by[0]] == [700, 701, 702, 703, 704]  # copies: smaller ids first
    assert ann.nearest(df.limit(0), df.limit(0)).collect() == []
    two = spark.createDataFrame([(0, [1.0, 0.0]), (1, [1.0, 1.0])], "vec_id long, embedding array<double>")
    assert [(r["query_id"], r["vec_id"]) for r in ann.nearest(two, two.where("vec_id = 0")).collect()] == [(0, 1)]


def test_vector_search_prunes_cells_and_splits_queries(spark):
    rng = np.random.default_rng(4)
    centres = rng.normal(size=(120, 32))
    x = centres[rng.integers(0, 120, 20_000)] + 0.35 * rng.normal(size=(20_000, 32))
    u = x / np.linalg.norm(x, axis=1, keepdims=True)
    q = ann.fit(u[:8000], ann.cells_for(20_000, 8000))
    assert len(q.centres) == 141 and ann.probes_for(u[:8000], q, 5, 0.98) < 0.25 * len(q.centres)
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>")
    asked = df.where("vec_id % 50 = 0")
    whole = sorted(map(tuple, ann.nearest(df, asked, sample=8000).collect()))
    few = asked.where("vec_id < 2000")
    small = ann.nearest(df, few, sample=8000, block_queries=7, block_rows=200).collect()
    # smaller blocks rerank more rows
    assert len(small) == 5 * 40 and sum(r["score"] for r in small) >= sum(w[3] for w in whole if w[0] < 2000) - 1e-9
    hits = 0
    for i in range(0, 20_000, 50):
        s = u @ u[i]
        s[i] = -9
        hits += len({v for a, _, v, _ in whole if a == i} & set(np.argsort(-s)[:5].tolist()))
    print("recall", hits / (5 * 400))
    assert hits / (5 * 400) >= 0.9


def test_vector_search_takes_any_finite_vector(spark):
    rows = [(0, [1e300, 1e300]), (1, [1e-300, 1e-300]), (2, [5e-324, 0.0]), (3, [1.0, 0.0]), (4, [-1.0, 0.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = [(r["vec_id"], r["score"]) for r in sorted(ann.nearest(df, df.where("vec_id = 0")).collect(), key=lambda r: r["rank"])]
    half = 1 / (2**0.5)
    assert [i for i, _ in got] == [1, 2, 3, 4] and [s for _, s in got] == pytest.approx([1, half, half, -half], abs=1e-15)


def test_nearest_finds_neighbours_that_codes_do_not_tell_apart(spark):
    """Tight groups of many rows, and queries unlike the other rows: scans and probes fitted on the rows at large miss these."""
    rng = np.random.default_rng(5)
    groups = rng.normal(size=(8, 32))
    tight = groups[rng.integers(0, 8, 6000)] + 0.02 * rng.normal(size=(6000, 32))
    apart = 0.05 * rng.normal(size=(6000, 32))
    apart[::50] += groups[0]
    apart[1::50] += groups[0]
    apart[::7] += groups[1]
    for x in (tight, apart):
        df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id bigint, embedding array<double>")
        found = {(r["query_id"], r["vec_id"]) for r in ann.nearest(df, df.where("vec_id % 50 = 0")).collect()}
        unit = x / np.linalg.norm(x, axis=1, keepdims=True)
        asked = np.arange(0, 6000, 50)
        score = unit[asked] @ unit.T
        score[np.arange(len(asked)), asked] = -2
        true = {(int(q), int(i)) for q, near in zip(asked, np.argsort(-score, axis=1)[:, :5]) for i in near}
        assert len(found) == len(true) and len(found & true) >= 0.95 * len(true)


def test_packing_is_gapless_and_equals_the_tokenizer(spark):
    from tokenizers import Tokenizer

    docs = spark.read.parquet(f"{SMALL}/documents.parquet").limit(60)
    rows = packing.pack(docs, queries.vocabulary("word_bpe_49k.json"), with_ids=True).collect()
    tok = Tokenizer.from_file(queries.vocabulary("word_bpe_49k.json"))
    want = {r["doc_id"]: [*tok.encode(r["text"], add_special_tokens=False).ids, 1] for r in docs.collect()}
    got, seqs = {}, {}
    for r in sorted(rows, key=lambda r: (r["doc_id"], r["start"])):
        assert r["start"] == len(got.setdefault(r["doc_id"], []))
        assert r["ids_crc32"] == zlib.crc32(np.array(r["token_ids"], "<u4").tobytes()) and r["doc_tokens"] == len(want[r["doc_id"]])
        got[r["doc_id"]] += r["token_ids"]
        seqs.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    assert got == want
    assert sorted(seqs) == list(range(len(seqs)))
    for k, pieces in seqs.items():
        at = 0
        for offset, length in sorted(pieces):
            assert offset == at
            at += length
        assert at == 2048 or k == max(seqs)


def test_tiff_codecs_and_reader(spark):
    rng = random.Random(2)
    for n in (0, 1, 5, 300, 4000, 20_000):
        for letters in (2, 20, 256):
            data = bytes(rng.randrange(letters) for _ in range(n))
            assert tiff.lzw_decode(tiff.lzw_encode(data)) == data and tiff.packbits_decode(tiff.packbits_encode(data)) == data
    assert tiff.lzw_encode(bytes([7, 7, 7, 8, 8, 7, 7, 6, 6])).hex() == "8001e0408044080c068080"  # the format's own example
    for lines in (1, 2, 3, 4, 5, 70, 200):
        payload = bytes(rng.randrange(256) for _ in range(lines * tiff.LINE))
        assert b"".join(p.data for p in tiff.read_tiff(tiff.write_tiff(tiff.text_pages(payload)))) == payload
    good = tiff.write_tiff(tiff.text_pages(b"a" * 576 * 70))
    df = spark.createDataFrame([(1, good, "z"), (2, b"junk", "z"), (3, None, "z"), (4, good[:200], "z")], "doc_id long, content binary, page string")
    rows = tiff.tiff_pages(df).collect()
    assert [(r["doc_id"], r["page"], r["error"] is None) for r in rows][:3] == [(1, 0, True), (1, 1, True), (2, 0, False)]


def plain_sets(rows, words):
    sets = {}
    for i, t in rows.items():
        w = re.findall(rb"[^\x20\x09-\x0d]+", (t or "").encode().translate(bytes.maketrans(bytes(range(65, 91)), bytes(range(97, 123)))))
        sets[i] = {tuple(w[k : k + words]) for k in range(len(w) - words + 1)} if len(w) >= words else {tuple(w)} if w else set()
    return sets


def plain_components(sets):
    """By every pair that shares a shingle."""
    parent = {i: i for i in sets}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    holders, both = {}, {}
    for i in sorted(sets):
        for s in sets[i]:
            for j in holders.setdefault(s, []):
                both[j, i] = both.get((j, i), 0) + 1
            holders[s].append(i)
    links = 0
    for (a, b), k in both.items():
        if 100 * k >= 80 * (len(sets[a]) + len(sets[b]) - k):
            links += 1
            x, y = root(a), root(b)
            parent[max(x, y)] = min(x, y)
    return {i: root(i) for i in sets}, links


def varied(base, edits, rng, tag):
    """A copy with so many words replaced, left out or put in."""
    out = list(base)
    for j in range(edits):
        at = rng.randrange(len(out))
        how = rng.randrange(3)
        if how == 0:
            out[at] = f"{tag}v{j}"
        elif how == 1:
            del out[at]
        else:
            out.insert(at, f"{tag}i{j}")
    return out


@pytest.mark.parametrize("words", [4, 5])
def test_near_duplicates_against_all_pairs(spark, words):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    rows = {r["doc_id"]: r["text"] for r in docs.collect()}
    rng = random.Random(words)
    key = 1_000_000
    for group in range(20):  # near-copies about the threshold, by differences of all kinds, from one base each
        base = [f"g{group}w{i}" for i in range(rng.choice((30, 120, 400)))]
        for k in range(14):
            rows[key] = " ".join(varied(base, rng.randint(0, max(1, len(base) // (9 * words))) if k % 2 else max(1, len(base) // (9 * words)), rng, f"g{group}k{k}"))
            key += 1
    base = [f"big{i}" for i in range(200)]
    for k in range(150):  # a large group, a fifth of it too far from the rest
        rows[key] = " ".join(varied(base, 12 if k % 5 == 0 else 2, rng, f"b{k}"))
        key += 1
    passage = " ".join(f"p{i}" for i in range(60))
    for k in range(120):  # a passage that many share
        rows[key] = f"{passage} " + " ".join(f"o{k}_{i}" for i in range(rng.randint(10, 40)))
        key += 1
    sets = plain_sets(rows, words)
    want, links = plain_components(sets)
    df = spark.createDataFrame(list(rows.items()), "doc_id long, text string")
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"], r["kept"]) for r in neardup.near_duplicates(df, words=words).collect()}
    lost = sum(got[i][1] != want[i] for i in rows)
    print(f"{links} links, {lost} rows of {len(rows)} in another component")
    assert got == {i: (len(sets[i]), want[i], want[i] == i) for i in rows}


def test_quality_on_held_out_rows(spark):
    d = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{d}/documents.parquet"), spark.read.parquet(f"{d}/labels.parquet")
    net = quality.train_quality(docs, labels)
    rows = docs.join(labels, "doc_id").where(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0).limit(400).collect()
    s = net.scores([r["text"].encode() for r in rows])
    y = np.array([r["quality"] for r in rows])
    assert (s[y == 1] >= 0.3).mean() > 0.97 and (s[y == 0] < 0.3).mean() > 0.8


def test_quality_sees_repeated_words_at_every_offset(spark):
    d = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{d}/documents.parquet"), spark.read.parquet(f"{d}/labels.parquet")
    net = quality.train_quality(docs, labels)
    rows = docs.join(labels, "doc_id").where("quality = 0").where(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0).select("text").collect()
    words = [t.split() for (t,) in rows]
    repeated = [" ".join(w).encode() for w in words if len(set(w)) < 0.3 * len(w)]
    for shift in range(4):
        assert (net.scores([b"x" * shift + t for t in repeated]) < 0.3).mean() > 0.9
    several = [b"the cat sat", b"ab ab ab ab ab ab ab ab ab", b"", repeated[0] * 400]
    assert np.allclose(net.scores(several), [net.scores([t])[0] for t in several], atol=1e-6)
    long = docs.where("length(text) > 30000").select("text", quality.spread(F.col("text"), 8192).alias("s")).head()
    assert len(long["s"]) <= 8192 and long["s"].endswith(long["text"][-1000:]) and long["s"].startswith(long["text"][:1000])


def plain_path(scores):
    """Viterbi word by word."""
    if not len(scores):
        return []
    n, state, came = scores.shape[1], scores[0].astype(float), []
    for row in scores[1:]:
        moves = state[:, None] - langid.SWITCH * (1 - np.eye(n))
        came.append(moves.argmax(axis=0))
        state = moves.max(axis=0) + row
    path = [int(state.argmax())]
    for c in came[::-1]:
        path.append(int(c[path[-1]]))
    return path[::-1]


def test_language_paths_and_held_out_rows(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    model = langid.train_languages(docs, per_language=60)
    found = langid.identify(docs, model).join(docs.select("doc_id", "lang"), "doc_id").where(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 3 == 1)
    assert found.select(F.avg((F.col("lang") == F.col("lang_pred")).cast("int"))).head()[0] > 0.96
    rng = np.random.default_rng(1)
    for n in (2, 4, 9, 40):  # the same labels as a plain walk, at any number of languages
        some = langid.LanguageModel([f"l{i:02d}" for i in range(n)], {}, np.zeros((1, n), np.float32), {})
        scores = [np.round(rng.normal(0, 6, (k, n)) * 64).astype(np.float32) / 64 for k in (0, 1, 5, 63, 64, 65, 400)]
        got = np.split(some.paths(np.concatenate(scores), np.array([len(s) for s in scores])), np.cumsum([len(s) for s in scores])[:-1])
        assert all(x.tolist() == plain_path(s) for s, x in zip(scores, got))
    assert model.label(["", "12 !!", "½ ²", "①", "\u0301"])[2] == [("und", 0.0)] * 5


def test_language_reads_long_runs_to_their_end():
    en, de = "the quick brown fox jumps over the lazy dog and runs through the woods", "der schnelle braune fuchs springt über den faulen hund und läuft durch den wald"
    model = langid.fit([en, de, "быстрая лиса прыгает через ленивую собаку"], ["en", "de", "ru"])
    joined = en.replace(" ", "") + de.replace(" ", "") * 6
    assert model.label([joined])[2][0][0] == "de"
    assert model.label(["the" + "быстраялисапрыгает" * 3])[2][0][0] == "ru"
    for text in (joined, "abcабв中文かな字.ไทย" * 40, "x" * 1000, "a\u0301б"):
        assert "".join(langid.pieces(text)) == text and max(map(len, langid.pieces(text))) <= langid.PIECE
    assert langid.pieces("日本語のテキスト") == ["日本語のテキスト"] and langid.pieces("2009年,") == ["2009年,"]
    split, labels, _ = model.label([joined + " the dog", "", "der hund"])
    assert [len(x) for x in split] == [len(x) for x in labels] == [3, 0, 2]


def test_language_stage_rejects_what_no_language_explains(spark):
    import corpus_pipeline as cp

    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    clean = [r["text"] for r in docs.where("lang IS NOT NULL AND length(text) > 200").orderBy("doc_id").groupBy("lang").agg(F.min_by("text", "doc_id").alias("text")).collect()]
    foreign = ["Быстрая лиса прыгает через ленивую собаку. " * 9, "敏捷的棕色狐狸跳过了懒狗" * 20, "zqxj wvkq xjzzq qqkxv jxwqz kvvzx " * 20, "12 34", None]
    mixed = ["\n".join(t[:200] for t in clean), clean[0][:400] + " " + foreign[0][:200]]
    rows = spark.createDataFrame(list(enumerate([*clean, *mixed, *foreign])), "doc_id long, text string")
    kept = {r["doc_id"] for r in cp.known_language(spark, rows, SMALL).collect()}
    assert kept == set(range(len(clean) + len(mixed)))


def test_secret_queries_find_what_a_full_scan_finds():
    scanner = secret_scan.Scanner()
    rng = random.Random(3)
    bits = ["token", "Secret", "api_key", "APIKEY", "passwd", " = ", ": ", '"', "'", "abc123/x", "AKIA", "ABCDEFGH12345678", "deadbeef", "0123456789abcdef", " ", "é", "\n", "sk_live_", "eyJ", "ghp_", "://", "@"]
    texts = ["".join(rng.choice(bits) for _ in range(rng.randint(0, 25))) for _ in range(3000)]
    full = [sorted((a, k, b) for k in range(len(scanner.rules)) for a, b in scanner.verify(k, t)) for t in texts]
    assert scanner.scan(texts) == full
    plain = re.compile(r"""(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
    assert [[m.span() for m in plain.finditer(t) if len(m[1]) >= 6] for t in texts] == [[(a, b) for a, k, b in x if k == 0] for x in full]


def test_bpe_tree_equals_the_library_and_is_a_monoid():
    import tiktoken

    path, pattern = queries.vocabulary("byte_bpe_multi_50k.tiktoken"), queries.splitting_pattern()
    tree = byte_bpe.tree(path, pattern)
    library = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=tree.ranks, special_tokens={})
    rng = random.Random(1)
    letters = ["a", "b", "e", "t", "h", "  ", " ", "\n", "é", "中", "1", "9", ".", "'s", "!", "\t", " ", "́", "🎉"]
    for _ in range(800):
        text = "".join(rng.choice(letters) for _ in range(rng.randint(0, 120)))
        want = library.encode_ordinary(text)
        assert tree.encode(text) == want
        assert ",".join(r[0] for r in tree.rows(text)) == ",".join(map(str, want))
        assert b"".join(r[2] for r in tree.rows(text)) == text.encode()
        word = "".join(rng.choice("abcdefghijklmnopqrstuvwxyzéthea") for _ in range(rng.randint(20, 400)))
        assert list(tree.encode_piece(word.encode())) == library.encode_ordinary(word)
    for word in ("a" * 3000, "the" * 1500, "abc" * 900):
        assert list(tree.encode_piece(word.encode())) == library.encode_ordinary(word)
    fresh = byte_bpe.BytePairTree(tree.ranks, pattern)
    parts = [bytes(rng.choice(b"abcdehitno rs") for _ in range(rng.randint(0, 9))) for _ in range(300)]
    for a, b, c in zip(parts, parts[1:], parts[2:]):  # a monoid
        x, y, z = map(fresh.reduced, (a, b, c))
        assert fresh.join(fresh.join(x, y), z) == fresh.join(x, fresh.join(y, z)) == fresh.reduced(a + b + c) == fresh.merge(a + b + c)
        assert fresh.join((), x) == x == fresh.join(x, ()) and fresh.decode(x) == a


def test_packing_looks_words_with_runs_of_marks_up_by_their_parts(monkeypatch):
    """Letters with marks after them never go through the whole tokenizer again, and come out as it would give them."""
    from tokenizers import Tokenizer

    path = queries.vocabulary("word_bpe_49k.json")
    tok, plain = packing.ChunkTokenizer(path), Tokenizer.from_file(path)
    rng = random.Random(5)
    marks = [c for c in map(chr, range(33, 127)) if not c.isalnum()]
    words = ["Straße", "été", "L", "don", "it", "re", "ÀÉÎ", "word", "zqxj", "s"]
    chunks = [rng.choice(words) + "".join(rng.choice(marks) for _ in range(rng.choice((0, 1, 1, 2, 3, 9, 64, 65)))) for _ in range(3000)]
    want = [np.array(plain.encode(c, add_special_tokens=False).ids, tok.dtype).tobytes() for c in chunks]
    monkeypatch.setattr(packing, "CACHE_ENTRIES", 8)
    assert [x for some in (chunks[i : i + 5] for i in range(0, 3000, 5)) for x in tok.encode(some)] == want
    seen = []
    monkeypatch.setattr(tok, "_learn_whole", seen.extend)
    tok._learn(["fresh###", "Fresh&&&", "fresh!"])
    assert seen == []


def test_bpe_nodes_are_shared_by_words_with_one_beginning():
    """A word that differs from a known one only after its first eight bytes takes two joins at most, not one per byte."""
    import tiktoken

    path, pattern = queries.vocabulary("byte_bpe_multi_50k.tiktoken"), queries.splitting_pattern()
    tree = byte_bpe.BytePairTree(byte_bpe.load_ranks(path), pattern)
    library = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=tree.ranks, special_tokens={})
    assert list(tree.encode_piece(b" zqxjkvwyq")) == library.encode_ordinary(" zqxjkvwyq")
    joins = tree.joins
    assert list(tree.encode_piece(b" zqxjkvwzz")) == library.encode_ordinary(" zqxjkvwzz")
    assert 1 <= tree.joins - joins <= 2


def test_bpe_chunks_with_loose_spaces_are_not_mixed_up_with_kept_ones(monkeypatch):
    import tiktoken

    path, pattern = queries.vocabulary("byte_bpe_multi_50k.tiktoken"), queries.splitting_pattern()
    tree = byte_bpe.BytePairTree(byte_bpe.load_ranks(path), pattern)
    library = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=tree.ranks, special_tokens={})
    monkeypatch.setattr(byte_bpe, "CACHE_ENTRIES", 7)  # every cache turns over and over
    rng = random.Random(3)
    parts = ["word", "wört,###", "b\n", "\nb", "b", "", "\x1f", "\u3000x", "x\u00a0", "don't", "'s", "'", "a\n\nb", "中文", "9.5", "w" * 70, "\n", "d'###", "été***"]
    for _ in range(1500):
        text = " ".join(rng.choice(parts) for _ in range(rng.randint(0, 12)))
        want = library.encode_ordinary(text)
        rows = tree.rows(text)
        assert ",".join(r[0] for r in rows) == ",".join(map(str, want)) and sum(r[1] for r in rows) == len(want)
        assert b"".join(r[2] for r in rows) == text.encode()
        kept = [*tree._chunks[0], *tree._chunks[1]]
        assert all(k == k.strip() and 0 < len(k) <= byte_bpe.KEPT_CHARS for k in kept)


def test_wrapped_and_commented_licences_are_found(spark):
    import textwrap

    texts, want = [], []
    for licence, rule in (("MIT", "mit_text"), ("BSD-3-Clause", "bsd3_text"), ("BSD-2-Clause", "bsd2_text"), ("GPL-3.0", "gpl3_header"), ("GPL-2.0", "gpl2_header"), ("LGPL-2.1", "lgpl21_header"), ("AGPL-3.0", "agpl3_header"), ("EPL-2.0", "epl2_header"), ("Zlib", "zlib_text"), ("ISC", "isc_text")):
        for sep in ("\n", "\n\n"):
            for width in (60, 72, 80):
                lines = sep.join(textwrap.fill(s, width) for s in licenses.RULES[licence][rule].split("\n")).split("\n")
                for mark in ("", "# ", " * ", "// "):
                    texts.append("int x\n\n" + "\n".join(mark + x for x in lines) + "\n\nint y")
                    want.append(licence)
        texts.append("\n".join(f"{k}. {textwrap.fill(s, 70)}" for k, s in enumerate(licenses.RULES[licence][rule].split("\n"), 1)))
        want.append(licence)
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r["doc_id"]: r["licenses"].split(",") for r in licenses.scan_licenses(df).collect()}
    assert [i for i, w in enumerate(want) if w not in got[i]] == []


def test_notices_between_other_words(spark, tmp_path):
    from tests.oracle import connect, difference

    cases = {
        "see lib.py licensed under the MIT License and others": "MIT",
        "Copyright 2019 somebody all rights reserved by them": "reserved",
        "// SPDX-License-Identifier: GPL-2.0-or-later": "GPL-2.0",
        "x = 1  # SPDX-License-Identifier: LGPL-3.0": "LGPL-3.0",
        "Dual-licensed under the MIT License, or licensed under the Apache License, Version 2.0": "Apache-2.0,MIT",
        "unlicensed under the MIT Licenses": "",
        'Licensed under the Apache License, Version 2.0 (the "License");': "",
        None: "",
        "": "",
    }
    df = spark.createDataFrame(list(enumerate(cases)), "doc_id long, text string")
    got = {r["doc_id"]: r["licenses"] for r in licenses.scan_licenses(df).collect()}
    assert got == dict(enumerate(cases.values()))
    con = connect(SMALL)
    df.coalesce(1).write.parquet(f"{tmp_path}/d")
    con.execute(f"CREATE OR REPLACE VIEW documents AS SELECT * FROM '{tmp_path}/d/*.parquet'")
    assert difference(licenses.scan_licenses(df), licenses.oracle(), con) == ""


def test_license_query_equals_sql(spark):
    from tests.oracle import connect, difference

    assert difference(queries.op3_license_sentences(spark, SMALL), licenses.oracle(), connect(SMALL)) == ""


def test_pipeline_stages_equal_plain_versions(spark):
    import corpus_pipeline as cp

    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    names = [n for n, _ in cp.STAGES]
    assert names == ["quality", "language", "near_duplicates", "personal_data", "packing"]
    one = cp.good_quality(spark, docs, SMALL)
    net = quality.train_quality(docs, spark.read.parquet(f"{SMALL}/labels.parquet"))
    assert {r["doc_id"] for r in one.collect()} == {r["doc_id"] for r in docs.collect() if net.scores([r["text"].encode()])[0] >= 0.3}
    assert one.columns == docs.columns
    masked = cp.without_personal_data(spark, docs, SMALL)
    assert masked.columns == docs.columns
    before = {r["doc_id"]: r["text"] for r in docs.collect()}
    for r in masked.collect():
        assert not pii.base_spans(r["text"]) or not pii.base_spans(before[r["doc_id"]])
        assert r["n_chars"] == len(r["text"]) or r["text"] == before[r["doc_id"]]
    kept = cp.one_of_each(spark, docs, SMALL)
    leaders = {r["doc_id"] for r in neardup.near_duplicates(docs).where("kept").collect()}
    assert {r["doc_id"] for r in kept.collect()} == leaders


def test_language_pass_holds_few_words_at_once(spark, monkeypatch):
    """The words of a large batch of texts, all different, reach the model in slices and leave its cache again."""
    model = langid.fit(["the cat sat on the mat", "der hund lief durch den wald"], ["en", "de"])
    held, walk = [], langid.LanguageModel._walk

    def watched(self, texts):
        out = walk(self, texts)
        held.append((sum(map(len, texts)), len(self._c_ids)))
        return out

    monkeypatch.setattr(langid.LanguageModel, "_walk", watched)
    batch = pa.RecordBatch.from_pydict({"text": [" ".join(f"w{i}x{k}" for k in range(500)) for i in range(2000)]})
    run = []
    monkeypatch.setattr(type(spark.range(0)), "mapInArrow", lambda self, f, schema: run.append(f) or self)
    langid.keep_identified(spark.createDataFrame([("",)], "text string"), model)
    list(run[0]([batch]))
    assert sum(n for n, _ in held) > 7 << 20 and max(n for n, _ in held) < 1_100_000 and max(words for _, words in held) < 320_000


def plain_lzw_encode(data: bytes) -> bytes:
    """Byte by byte and code by code."""
    acc, filled, out = 0, 0, bytearray()
    width, table, w = 9, {bytes([i]): i for i in range(256)}, b""

    def put(code: int) -> None:
        nonlocal acc, filled
        acc, filled = (acc << width) | code, filled + width
        while filled >= 8:
            filled -= 8
            out.append((acc >> filled) & 255)
        acc &= (1 << filled) - 1

    put(256)
    for i in range(len(data)):
        longer = w + data[i : i + 1]
        if longer in table:
            w = longer
            continue
        put(table[w])
        table[longer] = len(table) + 2
        w = data[i : i + 1]
        if len(table) + 2 >= 1 << width:
            width += 1
        if len(table) + 2 >= 4094:
            put(256)
            width, table = 9, {bytes([i]): i for i in range(256)}
    if w:
        put(table[w])
        if len(table) + 3 >= (1 << width) and width < 12:
            width += 1
    put(257)
    if filled:
        out.append((acc << (8 - filled)) & 255)
    return bytes(out)


def plain_lzw_decode(data: bytes) -> bytes:
    base = [bytes([i]) for i in range(256)] + [b"", b""]
    table, width, out = list(base), 9, []
    acc = filled = at = 0
    before = None
    while True:
        while filled < width:
            if at >= len(data):
                return b"".join(out)
            acc, filled, at = ((acc & ((1 << filled) - 1)) << 8) | data[at], filled + 8, at + 1
        filled -= width
        code = (acc >> filled) & ((1 << width) - 1)
        if code == 257:
            return b"".join(out)
        if code == 256:
            table, width, before = list(base), 9, None
            continue
        if before is None:
            word = table[code]
        else:
            word = table[code] if code < len(table) else before + before[:1]
            if code > len(table):
                raise ValueError("LZW code out of order")
            table.append(before + word[:1])
        out.append(word)
        before = word
        if len(table) + 1 >= 1 << width and width < 12:
            width += 1


def test_lzw_equals_the_plain_loops_in_less_time():
    import random
    import time

    from webcorpus.llm.tiff import lzw_decode, lzw_encode

    r = random.Random(3)
    noise = bytes(r.randrange(256) for _ in range(8000))
    some = [b"", b"a", b"a" * 9216, bytes(r.randrange(3) for _ in range(20_000)), *(noise[:n] for n in (253, 254, 255, 765, 766, 767, 1789, 1790, 1791, 3835, 3836, 3837, 3838, 7673, 7674, 8000))]
    for data in some:
        stored = lzw_encode(data)
        assert stored == plain_lzw_encode(data) and lzw_decode(stored) == data
        for broken in (stored[:-2], stored[: len(stored) // 2]):
            assert lzw_decode(broken) == plain_lzw_decode(broken)
    words = [bytes(r.randrange(97, 123) for _ in range(r.randrange(2, 9))) for _ in range(3000)]
    text = b" ".join(r.choice(words) for _ in range(60_000))

    def seconds(encode, decode):
        began = time.process_time()
        for at in range(0, len(text), 9216):
            assert decode(encode(text[at : at + 9216])) == text[at : at + 9216]
        return time.process_time() - began

    assert min(seconds(lzw_encode, lzw_decode) for _ in range(3)) < 0.75 * min(seconds(plain_lzw_encode, plain_lzw_decode) for _ in range(3))


def test_a_worker_keeps_nothing_for_stages_that_are_over(spark):
    import os

    from webcorpus import _tokenizer_assets

    path = _tokenizer_assets.path("word_bpe_49k.json")
    docs = spark.createDataFrame([(1, "some words of a text")], "doc_id long, text string").coalesce(1)

    def state(batches):
        for _ in batches:
            pass
        yield pa.RecordBatch.from_pydict({"pid": [os.getpid()], "n": [len(packing._tokenizers)]})

    def kept():
        rows = spark.range(0, 1, 1, 1).mapInArrow(state, "pid long, n long").collect()
        return {r["pid"]: r["n"] for r in rows}

    held = {}
    for _ in range(6):  # idle workers take turns
        packing.tokenised(docs, path, "text", "doc_id", 1).collect()
        held |= kept()
    assert 1 in held.values()
    for _ in range(6):
        neardup.signatures(docs, "text", "doc_id", 5).collect()
        held |= kept()
    assert set(held.values()) == {0}

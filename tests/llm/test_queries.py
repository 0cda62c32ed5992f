"""Every column of the registered queries against plain versions, and the stages on odd rows."""

import hashlib
import random
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from webcorpus.llm import byte_bpe, langid, pii, quality, queries, tiff

SMALL = "/root/testdata/sf0.001"


def sha(x):
    return hashlib.sha256(x if isinstance(x, bytes) else x.encode()).hexdigest()


@pytest.fixture(scope="module")
def texts(spark):
    rows = spark.read.parquet(f"{SMALL}/documents.parquet").select("doc_id", "text").collect()
    return {r["doc_id"]: r["text"] or "" for r in rows}


def by_id(df):
    rows = [r.asDict() for r in df.collect()]
    out = {r.pop("doc_id"): r for r in rows}
    assert len(out) == len(rows)
    return out


def test_op1_columns(spark, texts):
    plain = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}

    def ok(kind, found):
        digits = re.sub("[^0-9]", "", found)
        return kind == "email" or kind == "ip" and all(int(x) <= 255 for x in found.split(".")) or kind == "card" and 13 <= len(digits) <= 19 and pii.luhn(digits) or kind == "phone" and 9 <= len(digits) <= 15

    got = by_id(queries.op1_personal_data(spark, SMALL))
    assert got.keys() == texts.keys()
    for i, t in texts.items():
        base = [f"{k}:{m.start()}:{m.end()}" for k, p in plain.items() for m in re.finditer(p, t) if ok(k, m[0])]
        assert [got[i][f"n_{k}"] for k in plain] == [sum(s.startswith(k) for s in base) for k in plain]
        assert got[i]["base_sha256"] == sha(",".join(base)) and set(base) <= set(got[i]["spans"].split(",")) | {""}
        assert got[i]["n_added"] == len([s for s in got[i]["spans"].split(",") if s]) - len(base)


def test_op1_finds_what_is_planted_into_documents(texts):
    """Written-out addresses and phones without a plus, which no base expression knows, put between words of documents."""
    rng, net = random.Random(8), pii.tagger()
    planted, where = [], []
    for t in texts.values():
        words = t.split(" ")
        if len(words) < 30:
            continue
        made = rng.choice(("ana.lopez (at) post.example.com", "j.maier [at] mail [dot] de", "(415) 555-0134", "0049 301 5550134", "212-555-0187", "kim [ at ] web [ dot ] org"))
        at = rng.randrange(5, len(words) - 5)
        left = " ".join(words[:at])
        planted.append(f"{left} {made} " + " ".join(words[at:]))
        where.append((len(left) + 1, len(left) + 1 + len(made)))
    found = pii.all_spans(planted, net)
    assert pii.tagged_spans(planted, net) == pii.tagged_spans(planted, net, everywhere=True)
    exact = sum(any(s[1:] == w for s in every) for (_, every), w in zip(found, where))
    added = sum(len(every) - len(base) for base, every in found)
    base = sum(any(s[1:] == w for s in base) for (base, _), w in zip(found, where))
    print(f"planted {len(where)}, by the base {base}, found {exact}, spans added {added}")
    assert base == 0 and exact > 0.85 * len(where) and exact > 0.9 * added


def test_op5_columns(spark, texts):
    got = by_id(queries.op5_tiff_pages(spark, SMALL))
    assert got.keys() == texts.keys()
    stored = {r["doc_id"]: r["content"] for r in tiff.texts_to_tiff(spark.read.parquet(f"{SMALL}/documents.parquet")).collect()}
    for i, t in texts.items():
        raw = t.encode()
        payload = raw + b"\xff" * (576 if not raw else -len(raw) % 576)
        pages = tiff.read_tiff(bytes(stored[i]))
        assert b"".join(p.data for p in pages) == payload
        x = np.frombuffer(payload, np.uint8).astype(int)
        hist = ".".join(str(int(((x // 16) == k).sum()) * 1000 // len(x)) for k in range(16))
        step = sum(int(abs(row[1:] - row[:-1]).sum()) for row in x.reshape(-1, 576))
        want = {"n_bytes": len(raw), "payload_bytes": len(payload), "payload_sha256": sha(payload), "tail_crc32": zlib.crc32(payload[-32:]), "media_bytes": len(stored[i]), "media_sha256": sha(bytes(stored[i]))}
        assert got[i] == want | {"feature": f"pages={len(pages)};lines={len(x) // 576};sum={x.sum()};step={step};hist={hist}"}


def crc_mod(i, m):
    return zlib.crc32(str(i).encode()) % m


def test_op7_columns(spark, texts):
    docs, labels = spark.read.parquet(f"{SMALL}/documents.parquet"), spark.read.parquet(f"{SMALL}/labels.parquet")
    net = quality.train_quality(docs, labels)
    got = by_id(queries.op7_quality(spark, SMALL))
    assert got.keys() == texts.keys()
    for i, t in texts.items():
        score = plain_quality(net, t.encode())
        assert got[i]["held_out"] == (crc_mod(i, 5) == 0) and got[i]["score"] == pytest.approx(score, abs=1e-5) and got[i]["predicted"] == int(got[i]["score"] >= 0.3)
    # rows of the held-out fold can't change the model
    changed = labels.withColumn("quality", F.when(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0, 1 - F.col("quality")).otherwise(F.col("quality")))
    assert np.array_equal(quality.train_quality(docs, changed).tables, net.tables)


def plain_quality(net, raw):
    """One filter response at a time."""
    size = max(quality.WIDTH, len(raw))
    data = np.frombuffer(raw.ljust(size, b"\0") + b"\0" * quality.WIDTH, np.uint8)
    usable = size - quality.WIDTH + 1
    response = np.stack([sum(net.tables[j, data[p + j]] for j in range(quality.WIDTH)) for p in range(usable)])
    four = [bytes(data[p : p + 4]) for p in range(usable)]
    again = np.array([any(p >= lag and four[p] == four[p - lag] for lag in range(1, quality.LAGS + 1)) for p in range(usable)], float)
    chunks = [slice(s, min(s + quality.CHUNK, usable)) for s in range(0, max(1, usable - (quality.CHUNK - quality.HOP)), quality.HOP)]
    best = np.stack([np.maximum(response[c].max(axis=0), 0) for c in chunks])
    share = np.array([again[c].mean() for c in chunks]) * quality.REPEAT_SCALE
    z = np.concatenate([best.mean(axis=0), best.max(axis=0), [share.mean(), share.max()]])
    return 1 / (1 + np.exp(-(z @ net.weights + net.bias)))


def test_op8_columns(spark):
    mid = "/root/testdata/sf0.01"
    texts = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{mid}/documents.parquet").select("doc_id", "text").collect()}
    plain = [("assign", r"""(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 1, 6), ("access", r"AKIA[A-Z0-9]+", 0, 20), ("hex", r"[0-9a-f]+", 0, 24)]
    got = by_id(queries.op8_secrets(spark, mid))
    assert got.keys() == texts.keys()
    some = 0
    for i, t in texts.items():
        base = sorted((m.start(), k, m.end()) for k, (_, p, g, n) in enumerate(plain) for m in re.finditer(p, t) if len(m[g]) >= n)
        some += len(base)
        written = [f"{plain[k][0]}:{a}:{b}" for a, k, b in base]
        assert [got[i][f"n_{p[0]}"] for p in plain] == [sum(k == j for _, j, _ in base) for k in range(3)]
        assert got[i]["base_sha256"] == sha(",".join(written)) and set(written) <= set(got[i]["spans"].split(",")) | {""}
    assert some


def test_op9_columns(spark, texts):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    model = langid.train_languages(docs)
    got = by_id(queries.op9_language(spark, SMALL))
    assert got.keys() == texts.keys()
    for i, t in texts.items():
        words = [langid.core(p) for w in t.split() for p in langid.pieces(w)]
        want = plain_language(model, words)
        assert (got[i]["held_out"], got[i]["lang_pred"]) == (crc_mod(i, 3) == 1, want[0]) and got[i]["score"] == pytest.approx(want[1])
    # held-out rows can't change the model
    hidden = docs.where(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 3 != 1)
    assert np.array_equal(langid.train_languages(hidden).logp, model.logp)


def plain_language(model, words):
    from tests.llm.test_operators import plain_path

    scores = []
    for w in words:
        row = sum((model.logp[model.table.get(g, len(model.logp) - 1)] for g in langid.grams(w)), np.zeros(len(model.langs))) if w else np.zeros(len(model.langs))
        allowed = model.scripts.get(langid.script_of(next(c for c in w if c.isalpha()))) if w else None
        scores.append(row - (np.where(allowed, 0, langid.OTHER_SCRIPT) if allowed else 0))
    letters = np.zeros(len(model.langs))
    for w, label in zip(words, plain_path(np.array(scores)) if scores else []):
        letters[label] += len(w)
    return (model.langs[int(letters.argmax())], letters.max() / letters.sum()) if letters.sum() else ("und", 0.0)


def test_op10_columns_come_through_the_tree(spark, texts):
    import tiktoken

    path, pattern = queries.vocabulary("byte_bpe_multi_50k.tiktoken"), queries.splitting_pattern()
    tree = byte_bpe.BytePairTree(byte_bpe.load_ranks(path), pattern)
    library = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=tree.ranks, special_tokens={})
    got = by_id(queries.op10_byte_bpe(spark, SMALL))
    assert got.keys() == texts.keys()
    for i, t in texts.items():
        ids = library.encode_ordinary(t)
        assert got[i] == {"n_tokens": len(ids), "ids_sha256": sha(",".join(map(str, ids))), "decoded_sha256": sha(library.decode_bytes(ids))}
        assert ",".join(r[0] for r in tree.rows(t)) == ",".join(map(str, ids))
    print(f"{tree.joins} joins for {len(tree._pieces[0])} different pieces")
    assert tree.joins > len(tree._pieces[0])


def test_stages_on_odd_rows(spark, tmp_path):
    """Nulls in any column, empty and very long texts, repeated rows, clashing names, and tables without rows."""
    import corpus_pipeline as cp

    schema = "doc_id long, text string, lang string, source string, n_chars long, _lost long, _text string, score double"
    good = spark.read.parquet(f"{SMALL}/documents.parquet").where("length(text) > 300").orderBy("doc_id").limit(2).collect()
    long = " ".join(r["text"] for r in good) * 40 + " a@b.example"
    rows = [(r["doc_id"], r["text"], None, None, None, 1, "x", None) for r in good] * 2
    rows += [(None, None, None, None, None, None, None, None), (7_000_001, None, "en", "s", 0, 7, "y", 1.0), (7_000_002, "", "en", "s", 0, 7, "y", 1.0), (7_000_003, long, "en", "s", len(long), 7, "y", 1.0), (None, long, "en", "s", 3, 7, "y", 1.0)]
    odd = spark.createDataFrame(rows, schema)
    for name, stage in cp.STAGES:
        out = stage(spark, odd, SMALL)
        got = out.collect()
        assert stage(spark, odd.limit(0), SMALL).collect() == []
        if name != "packing":
            assert out.columns == odd.columns
        if name == "near_duplicates":  # rows of one id go or stay together; rows without one stay
            assert len(got) == len(rows)
        elif name == "personal_data":
            assert len(got) == len(rows) and sum("[EMAIL]" in (r["text"] or "") for r in got) == 2
            assert all(r["n_chars"] == (None if r["text"] is None else len(r["text"])) for r in got)
        elif name == "packing":
            assert sum(r["start"] == 0 for r in got) == len(rows) and sum(r["length"] for r in got if r["doc_id"] == 7_000_002) == 1
        else:
            kept = [r["text"] for r in got]
            assert None not in kept or name == "quality"
            assert all(kept.count(t) == [r[1] for r in rows].count(t) for t in set(kept))


def test_language_and_packing_stages_equal_plain_versions(spark, texts):
    import corpus_pipeline as cp
    from tokenizers import Tokenizer

    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    model = langid.train_languages(docs)
    trusted = dict(zip(texts, model.trusted(list(texts.values()))))
    assert {r["doc_id"] for r in cp.known_language(spark, docs, SMALL).collect()} == {i for i, (p, k, s) in trusted.items() if p != "und" and k >= 0.5 and s >= 0.2}
    tok = Tokenizer.from_file(queries.vocabulary("word_bpe_49k.json"))
    got = {}
    for r in sorted(cp.packed(spark, docs, SMALL).collect(), key=lambda r: (r["doc_id"], r["start"])):
        got.setdefault(r["doc_id"], []).extend(r["token_ids"])
    assert got == {i: [*tok.encode(t, add_special_tokens=False).ids, 1] for i, t in texts.items()}

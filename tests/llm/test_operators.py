"""Each operator against a brute-force version on a small table with awkward rows, and on an empty one."""

import hashlib
import math
import os
import random
import re
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from triplegrid.llm import (
    compaction, decontamination, katz, language_id, mixing, near_dup, pii, quality_classifier, quality_rules, registry, token_shards,
)
from triplegrid.llm.common import fresh_path
from triplegrid.llm.wavelet import WaveletMatrix
from triplegrid.llm.words import raw

PROSE = "the quick brown fox jumps over the lazy dog and runs to the river while it is raining on the hills of the north"
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, score double, size string, key string, n_words int, start long"


def rows():
    base = PROSE.split()
    texts = [" ".join(base[(i * k) % len(base)] for i in range(30 + 3 * k)) for k in range(1, 25)]
    texts += [texts[0], texts[0] + " tail", texts[3].upper(), None, "", " \n\t ", "word", "Ünïcödé words héré\nsame line\nsame line", "x" * 30_000, "a b " * 4_000]
    texts += ["mail me at jo.doe@mail.example.com or +1 (415) 555-0100, ip 10.0.0.256 or 10.0.0.25, card 4111 1111 1111 1111."]
    out = [(k, t, None if k % 7 == 0 else ("en", "de")[k % 2], None if k % 5 == 0 else f"s{k % 3}", 0, 0.5, "z", "k", 1, 2) for k, t in enumerate(texts)]
    return [*out, (None, PROSE, "en", "s1", 0, 0.5, "z", "k", 1, 2)]


@pytest.fixture(scope="module")
def sf(spark, tmp_path_factory):
    d = str(tmp_path_factory.mktemp("small"))
    spark.createDataFrame(rows(), SCHEMA).repartition(3).write.parquet(f"{d}/documents.parquet")
    spark.createDataFrame([(k, k % 2, 0) for k in range(0, 30)] + [(None, 1, 0), (3, None, 0)], "doc_id long, quality int, toxic int").write.parquet(f"{d}/labels.parquet")
    spark.createDataFrame([(1, PROSE), (2, "quick Brown fox"), (3, None), (4, ""), (5, PROSE), (None, "the lazy")], "item_id long, text string").write.parquet(f"{d}/benchmark.parquet")
    return d


@pytest.fixture(scope="module")
def empty(spark, tmp_path_factory):
    d = str(tmp_path_factory.mktemp("empty"))
    spark.createDataFrame([], SCHEMA).write.parquet(f"{d}/documents.parquet")
    spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(f"{d}/labels.parquet")
    spark.createDataFrame([], "item_id long, text string").write.parquet(f"{d}/benchmark.parquet")
    return d


def texts():
    return {r[0]: r[1] for r in rows()}


@pytest.mark.parametrize("name", sorted(registry.QUERIES))
def test_empty_tables_give_no_rows(spark, empty, name):
    assert registry.QUERIES[name](spark, empty).count() == 0


def test_quality_rules(spark, sf):
    got = {r.doc_id: r for r in registry.QUERIES["op10_quality_rules"](spark, sf).collect()}
    assert len(got) == len(rows())
    for i, t in texts().items():
        w = re.findall(r"[^\x20\x09-\x0D]+", t or "")
        grams = Counter(zip(w, w[1:], w[2:]))
        hit = {p for k in range(len(w) - 2) if grams[tuple(w[k : k + 3])] > 1 for p in (k, k + 1, k + 2)}
        lines = [x for x in (t or "").split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
        r = got[i]
        assert (r.n_words, r.word_chars, r.n_repeat_words, r.n_dup_lines) == (len(w), sum(map(len, w)), len(hit), len(lines) - len(set(lines)))
        assert r.base_failed == (len(w) < 50 or 100 * len(hit) > 50 * len(w)) and not (r.kept and r.base_failed)


def test_quality_rules_name_what_failed(spark):
    text = " ".join(f"$$$w{k}" for k in range(60))
    out = quality_rules.apply_rules(quality_rules.measure(spark.createDataFrame([(1, text)], "doc_id long, text string"))).first()
    assert set(out.failed_rules) == {"symbols", "stop_words"} and not out.kept


def plain_tokenizer():
    from triplegrid._tokenizer_assets import path
    from tokenizers import Tokenizer

    return Tokenizer.from_file(path(token_shards.TOKENIZER))


def test_token_shards(spark, sf):
    got = sorted(registry.QUERIES["op2_token_shards"](spark, sf).collect(), key=lambda r: r.start)
    assert len(got) == len(rows())
    plain, at = plain_tokenizer(), 0
    for r, i in zip(got, [None, *sorted(k for k in texts() if k is not None)], strict=True):
        ids = np.array([*plain.encode(texts()[i] or "", add_special_tokens=False).ids, 0], "<u4")
        assert (r.doc_id, r.start, r.n_tokens, r.ids_crc32) == (i, at, len(ids), zlib.crc32(ids.tobytes()))
        at += len(ids)


@settings(max_examples=60, deadline=None)
@given(st.lists(st.lists(st.sampled_from([" ", "  ", "\n", "\t", "\x1c", "\x85", "\xa0", "\u2003", "\u3000", "\u200b", "a", "word", " it's", "'ll", "12", "é", "日本", ".", "!?", "\r\n", "\u0301", "×", "<|endoftext|>"]), max_size=30).map("".join), max_size=12), st.integers(1, 40))
def test_pieces_have_the_ids_of_whole_texts(many, memory):
    """Pieces, their memory and added tokens against the plain tokenizer, also when the memory overflows."""
    token_shards.CACHE, before = memory, token_shards.CACHE
    try:
        enc = token_shards.encoder(token_shards.TOKENIZER)
        ids, sizes = enc.encode(*raw(pa.array([*many, None, ""], pa.string())))
    finally:
        token_shards.CACHE = before
    upto, plain = np.append(0, np.cumsum(sizes)), plain_tokenizer()
    for i, text in enumerate([*many, "", ""]):
        assert ids[upto[i] : upto[i + 1]].tolist() == [*plain.encode(text, add_special_tokens=False).ids, 0]


def test_wavelet_matrix_answers():
    ids = np.random.default_rng(1).choice([0, 1, 5, 9, 300, 50_256], 5_000).astype(np.uint16)
    m = WaveletMatrix.from_bytes(WaveletMatrix.build(ids, 16).to_bytes())
    assert (m.decode() == ids).all() and (m.access(np.arange(5_000)) == ids).all()
    for t in (0, 1, 9, 50_256):
        where = np.flatnonzero(ids == t)
        assert (m.select(t, np.arange(len(where))) == where).all()
        assert (m.rank(np.full(50, t), np.arange(0, 5_000, 100)) == [(ids[:k] == t).sum() for k in range(0, 5_000, 100)]).all()


def test_mixing_reaches_targets(spark, sf):
    got = registry.QUERIES["op3_mixing"](spark, sf).collect()
    assert sorted(map(str, got)) == sorted(map(str, registry.QUERIES["op3_mixing"](spark, sf).collect()))
    by, source = {}, {r[0]: r[3] for r in rows()}
    for r in got:
        assert r.size == len(re.findall(r"[^\x20\x09-\x0D]+", texts()[r.doc_id] or "")) and r.taken <= 3 * r.size and (r.size == 0 or r.taken % r.size == 0)
        by.setdefault(source[r.doc_id], []).append(r)
    total = sum(r.size for r in got)
    assert math.isclose(sum(rs[0].target for rs in by.values()), total)
    for rs in by.values():
        assert rs[0].target <= 3 * rs[0].source_size + 1e-6
        assert abs(sum(r.taken for r in rs) - rs[0].target) <= max(r.size for r in rs) / 2 + 1


def test_mixing_weights_documents(spark):
    df = spark.createDataFrame([(k, "a b", "s", 1000.0 if k % 2 else 0.001) for k in range(400)] + [(1000 + k, "a b", "t", 1.0) for k in range(400)], "doc_id long, text string, source string, w double")
    out = mixing.mix(df, weights=(1, 3), doc_weight="w").where("_doc.source = 's'")
    odd = out.where("_doc.doc_id % 2 = 1").agg(F.sum("copies")).first()[0]
    assert odd > 0.9 * out.agg(F.sum("copies")).first()[0]


def test_mixing_draws_by_inclusion_odds(spark):
    """Chances are in proportion to weights up to the cap; they add up to the target, and the draws follow them."""
    df = spark.createDataFrame([(k, "a b", "s", float(1 + k % 4)) for k in range(4000)] + [(9000 + k, "a b", "t", 1.0) for k in range(4000)], "doc_id long, text string, source string, w double")
    out = mixing.mix(df, weights=(1, 3), doc_weight="w").where("_doc.source = 's'").groupBy("_doc.w").agg(F.avg("copies").alias("c"), F.sum(F.col("copies") * F.col("size")).alias("n"), F.first("target").alias("t")).collect()
    assert abs(sum(r.n for r in out) - out[0].t) <= 2
    c = {r.w: r.c for r in out}
    assert all(abs(c[float(w)] - 0.2 * w) < 0.05 for w in (1, 2, 3, 4))
    classes = spark.createDataFrame([("s", 1, 100, 50), ("s", 2, 100, 50), ("s", 50, 10, 5)], "_src string, _w long, words long, n long")
    targets = spark.createDataFrame([("s", 210, 250.0, 1)], "_src string, source_size long, target double, buckets long")
    got = {r._w: r.whole + r.chance for r in mixing.inclusion(classes, targets).collect()}
    assert got[50] == 3 and math.isclose(got[2], 2 * got[1]) and math.isclose(100 * got[1] + 100 * got[2] + 30, 250)


def test_mixing_splits_equal_rows(spark):
    """A third of all rows alike, null ids among them: the target is still met, and reruns agree."""
    df = spark.createDataFrame([(None, "a b c", "s")] * 300 + [(7, "d e f", "s")] * 300 + [(k, "g h i", "t") for k in range(100, 400)], "doc_id long, text string, source string")
    runs = [mixing.mix(df, weights=(1, 1)).select("_doc.source", "size", "copies", "target").collect() for _ in range(2)]
    assert sorted(map(str, runs[0])) == sorted(map(str, runs[1])) and len(runs[0]) == 900
    for s in "st":
        own = [r for r in runs[0] if r.source == s]
        assert abs(sum(r["size"] * r.copies for r in own) - own[0].target) <= 3


def test_personal_data_base_spans(spark, sf):
    got = {r.doc_id: r for r in registry.QUERIES["op4_pii"](spark, sf).collect()}
    assert len(got) == len(rows())
    i, t = next((i, t) for i, t in texts().items() if t and "example.com" in t)
    spans = [(k, *re.search(p, t).span()) for k, p in (("email", r"jo\.doe@[a-z.]+com"), ("ip", r"10\.0\.0\.25(?=,)"), ("card", r"4111[ 1]+1"), ("phone", r"\+1 \(415\) 555-0100"))]
    told = ",".join(f"{k}:{a}:{b}" for k, a, b in spans)
    assert got[i].base_sha256 == hashlib.sha256(told.encode()).hexdigest() and set(told.split(",")) <= set(got[i].spans.split(","))
    assert (got[i].n_email, got[i].n_ip, got[i].n_card, got[i].n_phone) == (1, 1, 1, 1) and got[None].spans == ""


def test_personal_data_adds_spelt_addresses(spark):
    df = spark.createDataFrame([(k, f"please mail anna{k}.b(at)example(dot)com now") for k in range(30)] + [(99, "contact ann@example.com today")], "doc_id long, text string")
    out = {r.doc_id: r.spans for r in pii.find(df).collect()}
    assert [(x.kind, x.base) for x in out[3]] == [(0, False)] and out[99][0].base


def test_language(spark, tmp_path):
    words = {"en": "the of and river stone house", "de": "der die und fluss stein haus"}
    data = [(k, " ".join(words[("en", "de")[k % 2]].split()[(k * j) % 6] for j in range(1, 40)), ("en", "de")[k % 2]) for k in range(200)]
    data += [(900, None, "en"), (901, "12 34", "de"), (902, "", None)]
    spark.createDataFrame(data, "doc_id long, text string, lang string").write.parquet(f"{tmp_path}/documents.parquet")
    got = {r.doc_id: r for r in registry.QUERIES["op5_language"](spark, str(tmp_path)).collect()}
    assert all(got[k].lang_pred == "und" and got[k].score == 0 for k in (900, 901, 902))
    assert sum(got[k].lang_pred == lang for k, _, lang in data[:200]) >= 198
    model = language_id.train(spark.read.parquet(f"{tmp_path}/documents.parquet"), F.lit(True))
    far = spark.createDataFrame([(1, "zzqx jjkw vvvq xxyz qqqq")], "doc_id long, text string")
    assert language_id.predict(far, model).first().lang_pred == "und"


def test_decontamination(spark, sf):
    got = {r.doc_id: r for r in registry.QUERIES["op6_decontamination"](spark, sf).collect()}
    word = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    low = str.maketrans({c: chr(c + 32) for c in range(65, 91)})
    items = {"1": PROSE, "2": "quick Brown fox", "5": PROSE}
    windows = {}
    for i, t in items.items():
        w = word.findall(t.translate(low))
        for k in range(max(1, len(w) - 12)):
            windows.setdefault(tuple(w[k : k + 13]), set()).add(i)
    for i, t in texts().items():
        w = word.findall((t or "").translate(low))
        hit, found = set(), set()
        for n in {len(x) for x in windows}:
            for k in range(len(w) - n + 1):
                if (x := tuple(w[k : k + n])) in windows:
                    hit |= set(range(k, k + n))
                    found |= windows[x]
        r = got[i]
        assert (r.n_words, r.n_hit, r.n_items) == (len(w), len(hit), len(found))
        assert r.items_sha256 == hashlib.sha256(",".join(sorted(found)).encode()).hexdigest() and r.contaminated == (len(hit) > 0 and 20 * len(hit) >= len(w))


def test_decontamination_in_blocks(spark, sf, monkeypatch):
    key = lambda df: sorted(str((r.key.doc_id, r.n_words, r.spans, r["items"])) for r in df.select("key", "n_words", "spans", "items").collect())
    docs, bench = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text"), spark.read.parquet(f"{sf}/benchmark.parquet")
    whole = key(decontamination.hits(docs, bench))
    monkeypatch.setattr(decontamination, "BLOCK_WORDS", 1)
    assert key(decontamination.hits(docs, bench)) == whole


def test_decontamination_in_blocks_keeps_every_row(spark, monkeypatch):
    """Repeated rows and different documents of one id and length: each row has its own answer, however many blocks there are."""
    texts = ["one two three four", "four three two one", "one two nine nine", "nine nine three four"]
    docs = spark.createDataFrame([(i, t) for t in texts for i in (None, None, 7)], "doc_id long, text string").repartition(2)
    bench = spark.createDataFrame([(1, "one two"), (2, "three four"), (3, "two three four")], "item_id long, text string")
    told = {texts[0]: ([(0, 4)], ["1", "2", "3"]), texts[1]: ([], []), texts[2]: ([(0, 2)], ["1"]), texts[3]: ([(2, 4)], ["2"])}
    want = sorted(str((i, 4, *told[t])) for t in texts for i in (None, None, 7))
    for words in (10**6, 1):
        monkeypatch.setattr(decontamination, "BLOCK_WORDS", words)
        got = decontamination.hits(docs, bench).collect()
        assert sorted(str((r.key.doc_id, r.n_words, [tuple(s) for s in r.spans], r["items"])) for r in got) == want


def test_compaction(spark, sf):
    got = registry.QUERIES["op7_sharding"](spark, sf)
    want = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "lang", "source", F.length("text").cast("long").alias("n_chars"), F.md5(F.col("text").cast("binary")).alias("text_md5"))
    assert sorted(map(str, got.collect())) == sorted(map(str, want.collect()))


def test_manifest_versions(spark):
    store = compaction.Store(spark, fresh_path(spark, "store"), fan_in=3)
    df = spark.range(100).select("id")
    for k in range(3):
        assert store.append(df.where(F.col("id") % 3 == k)) == k + 1
    assert store.compact() == 4 and len(store.manifest()["runs"]) == 1 and store.read().count() == 100 and store.read(2).count() == 67
    with pytest.raises(compaction.Conflict):
        store.commit(3, df.schema, [])
    store.vacuum()
    assert store.read().count() == 100


def test_arrivals_of_other_columns(spark):
    """Columns are united, also through a merge; clashes are refused; an arrival without rows adds no run."""
    store = compaction.Store(spark, fresh_path(spark, "store"), fan_in=2, low=0.0, high=100.0)
    store.append(spark.createDataFrame([(1, "a")], "id long, t string"))
    store.append(spark.createDataFrame([(2,)], "id long"))
    store.append(spark.createDataFrame([(3, 0.5, "x")], "id long, w double, __arrival string"), F.col("id"))
    version = store.append(spark.createDataFrame([], "id long, t string"))
    assert version == 3 and len(store.manifest()["runs"]) == 3
    for bad in ("id string", "ID long"):
        with pytest.raises(ValueError):
            store.append(spark.createDataFrame([], bad))
    want = [(1, "a", None, None), (2, None, None, None), (3, None, 0.5, "x")]
    assert sorted(map(tuple, store.read().collect())) == want
    store.compact()
    store.vacuum()
    assert len(store.manifest()["runs"]) == 1 and sorted(map(tuple, store.read().collect())) == want


def test_personal_data_of_long_texts(spark):
    """Offsets across chunks of matches, and time that grows with the matches."""
    n = 5 * pii.CHUNK + 3
    text = " ".join(f"u{k}@mail{k % 7}.org and 10.0.{k % 256}.{k % 200}" for k in range(n))
    got = pii.find(spark.createDataFrame([(1, text)], "doc_id long, text string")).first().spans
    want = [(k, *m.span()) for k, p in ((0, r"u\d+@mail\d\.org"), (1, r"10\.0\.\d+\.\d+")) for m in re.finditer(p, text)]
    assert [(x.kind, x.s, x.e) for x in got if x.base] == want


def brute_spans(text):
    """The base contract in plain Python."""
    out = []
    luhn = lambda d: sum(x if i % 2 == 0 else (2 * x - 9 if x > 4 else 2 * x) for i, x in enumerate(map(int, reversed(d)))) % 10 == 0
    digits = lambda m: re.sub("[^0-9]", "", m)
    for kind, pattern, ok in (
        ("email", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", lambda m: True),
        ("ip", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", lambda m: all(int(x) <= 255 for x in m.split("."))),
        ("card", r"[0-9]([\x20-]?[0-9])+", lambda m: 16 <= len(digits(m)) <= 19 and luhn(digits(m))),
        ("phone", r"\+[0-9][\x20().0-9-]+[0-9]", lambda m: 8 <= len(digits(m)) <= 15),
    ):
        out += [f"{kind}:{m.start()}:{m.end()}" for m in re.finditer(pattern, text or "") if ok(m.group())]
    return out


def test_base_spans_equal_the_contract(spark):
    r = random.Random(7)
    bits = ["a.b@c-d.e.f", "x@", "@y.z", " ", ".", "-", "+", "10.0.0.1", "1.2.3.4.5.6.7.8.9", "256.1.1.1", "4111 1111 1111 1111", "4111-1111-1111-1112", "+1 (415) 555-0100", "0", "7", "999", "😀", "é", "\n", "(", ")", "mail"]
    many = ["".join(r.choice(bits) for _ in range(r.randrange(25))) for _ in range(400)]
    got = {r.doc_id: r for r in pii.find(spark.createDataFrame(list(enumerate(many)), "doc_id long, text string")).withColumn("b", pii.told(F.filter("spans", lambda x: x["base"]))).collect()}
    for i, t in enumerate(many):
        assert got[i].b == ",".join(brute_spans(t))


@pytest.mark.parametrize("partition,batch", [(10**9, 10**9), (3000, 2500)])
def test_katz(spark, sf, monkeypatch, partition, batch):
    monkeypatch.setattr(katz, "PARTITION", partition)
    monkeypatch.setattr(katz, "BATCH", batch)
    docs = {i: (t or "").encode().lower().split() + [None] for i, t in texts().items()}
    train = [i for i in docs if zlib.crc32(("" if i is None else str(i)).encode()) % 10]
    uni, bi = Counter(), Counter()
    for i in train:
        uni.update(docs[i])
        bi.update(zip(["<s>", *docs[i][:-1]], docs[i], strict=True))
    n, low = sum(uni.values()), lambda c: [sum(x == r for x in c.values()) for r in range(1, 7)]
    model = katz.Model.of(n, len(uni), low(uni))
    d1, d2 = [*model.first, 1.0], [*katz.good_turing(low(bi)), 1.0]
    p1 = lambda w: d1[min(uni[w], 6)] * uni[w] / n if uni[w] else model.unseen
    total = {**uni, "<s>": uni[None]}
    after = {}
    for (h, w), c in bi.items():
        after.setdefault(h, []).append((w, c))

    def p(h, w):
        if h not in after:
            return p1(w)
        left = 1 - sum(d2[min(c, 6)] * c for _, c in after[h]) / total[h]
        scale = 1.0
        if left < 1e-12:
            left, scale = 1 / (total[h] + 1), total[h] / (total[h] + 1)
        c = bi[h, w]
        return scale * d2[min(c, 6)] * c / total[h] if c else left / (1 - sum(p1(x) for x, _ in after[h])) * p1(w)

    for h in list(after)[:5]:
        assert math.isclose(sum(p(h, w) for w in uni) + p(h, "unheard"), 1, rel_tol=1e-9)
    for r in katz.op8_lm_scoring(spark, sf).collect():
        t = docs[r.doc_id]
        assert math.isclose(r.score, sum(math.log10(p(h, w)) for h, w in zip(["<s>", *t[:-1]], t, strict=True)), rel_tol=1e-6, abs_tol=1e-9)
        assert math.isclose(r.base_score, sum(math.log10((uni[w] + 0.1) / (n + 0.1 * (len(uni) + 1))) for w in t), rel_tol=1e-9)
        assert (r.n_tokens, r.n_known, r.train_tokens) == (len(t), sum(uni[w] > 0 for w in t), n)


def test_katz_looks_up_other_texts(spark, sf, monkeypatch):
    """The stored tables alone give the probabilities that the operator sums, and those of words no text has together."""
    monkeypatch.setattr(katz, "PARTITION", 3000)
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    trained, _ = katz.train(docs)
    wanted = {r.doc_id: r.score for r in katz.score(docs).collect()}
    i = next(k for k, t in texts().items() if t and t.startswith("mail me"))
    words = [*texts()[i].encode().lower().decode().split(), None]
    told = sum(trained.lookup(h, w) for h, w in zip([None, *words[:-1]], words, strict=True))
    assert math.isclose(told, wanted[i], rel_tol=1e-9)
    vocabulary = {w for k, t in texts().items() if zlib.crc32(("" if k is None else str(k)).encode()) % 10 for w in (t or "").encode().lower().decode().split()}
    for h in ("brown", "unheard", None):
        total = sum(10 ** trained.lookup(h, w) for w in [*vocabulary, None, "unheard-of"])
        assert math.isclose(total, 1, rel_tol=1e-9)


def brute_groups(docs, words, percent):
    sets = {}
    for i, t in docs.items():
        w = (t or "").encode().lower().split()
        sets[i] = {tuple(w[k : k + words]) for k in range(len(w) - words + 1)} if len(w) >= words else {tuple(w)} if w else set()
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    ids = sorted(sets)
    for k, a in enumerate(ids):
        for b in ids[:k]:
            x = len(sets[a] & sets[b])
            if sets[a] and sets[b] and 100 * x >= percent * (len(sets[a]) + len(sets[b]) - x):
                p, q = find(a), find(b)
                root[max(p, q)] = min(p, q)
    return {i: (len(sets[i]), find(i)) for i in sets}


def test_near_duplicates(spark, sf):
    got = registry.QUERIES["op9_near_dup"](spark, sf).collect()
    want = brute_groups({i: t for i, t in texts().items() if i is not None}, 2, 80)
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in got if r.doc_id is not None} == want
    assert all(r.kept == (r.doc_id == r.component_id) for r in got if r.doc_id is not None) and [r.kept for r in got if r.doc_id is None] == [True]


def test_near_duplicates_of_repeated_and_null_ids(spark):
    """Every row is a document: unlike texts of one id keep their own links, and a null id neither links nor goes."""
    other = " ".join(f"o{k}" for k in range(40))
    data = [(5, PROSE, "a"), (5, other, "b"), (7, PROSE + " end", "c"), (8, other + " end", "d"), (None, PROSE, "e"), (5, other, "f"), (9, None, "g"), (9, "", "h")]
    docs = spark.createDataFrame(data, "doc_id long, text string, row string").repartition(3)
    got = sorted((str(r.doc_id), r.component_id, r.kept) for r in near_dup.groups(docs, words=2).collect())
    assert got == [("5", 5, True)] * 3 + [("7", 5, False), ("8", 5, False), ("9", 9, True), ("9", 9, True), ("None", None, True)]
    stay = {r.row for r in near_dup.representatives(docs, words=2).collect()}
    assert stay - {"b", "f", "g", "h"} == {"a", "e"} and len(stay & {"b", "f"}) == 1 and len(stay & {"g", "h"}) == 1


@pytest.mark.parametrize("n", [3, 50, 400])
def test_forests_connect_what_pairs_connect(n):
    r = np.random.default_rng(n)
    a, b = r.integers(0, n, 2 * n), r.integers(0, n, 2 * n)

    def parts(pairs):
        root = {k: k for k in {*a, *b}}
        for x, y in pairs:
            while root[x] != x:
                x = root[x]
            while root[y] != y:
                y = root[y]
            root[max(x, y)] = min(x, y)
        return sum(k == v for k, v in root.items())

    kept = near_dup.forest(a, b)
    assert parts(zip(a, b, strict=True)) == parts(zip(a[kept], b[kept], strict=True)) == len({*a, *b}) - len(kept)


def test_near_duplicates_in_a_star(spark):
    """Copies like their origin but unlike each other: all pairs are tested, none is lost."""
    r = np.random.default_rng(2)
    origin = [f"w{k}" for k in range(300)]
    docs = {500: " ".join(origin)}
    for k in range(120):
        w = list(origin)
        for j in r.choice(300, 14, replace=False):
            w[j] = f"x{k}-{j}"
        docs[k] = " ".join(w)
    got = near_dup.groups(spark.createDataFrame(list(docs.items()), "doc_id long, text string").repartition(4), words=2)
    assert {x.doc_id: (x.n_shingles, x.component_id) for x in got.collect()} == brute_groups(docs, 2, 80)


def held_out_figures(spark, sf_dir):
    """Accuracy of quality at the contract's threshold, area under its curve, and accuracy of language, over held-out documents."""
    labels = {r.doc_id: r.quality for r in spark.read.parquet(f"{sf_dir}/labels.parquet").collect()}
    got = [(r.score, r.predicted, labels[r.doc_id]) for r in registry.QUERIES["op1_quality"](spark, sf_dir).where("held_out").collect() if labels.get(r.doc_id) is not None]
    good, bad = [s for s, _, y in got if y == 1], [s for s, _, y in got if y == 0]
    above = sum((g > b) + 0.5 * (g == b) for g in good for b in bad) / (len(good) * len(bad))
    lang = {r.doc_id: r.lang for r in spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "lang").collect()}
    told = [(r.lang_pred, lang[r.doc_id]) for r in registry.QUERIES["op5_language"](spark, sf_dir).where("held_out").collect() if lang[r.doc_id] is not None]
    return np.mean([p == y for _, p, y in got]), above, np.mean([a == b for a, b in told]), len(got), len(told)


@pytest.mark.skipif(not os.path.isdir("/root/testdata/sf0.01"), reason="no tables")
def test_held_out_accuracy(spark):
    quality, area, language, *n = held_out_figures(spark, "/root/testdata/sf0.01")
    assert min(n) > 50 and quality > 0.9 and area > 0.95 and language > 0.9


def test_quality_classifier_learns(spark, tmp_path):
    good = [(k, " ".join(PROSE.split()[(k * j) % 22] for j in range(1, 60 + k % 9))) for k in range(0, 400, 2)]
    bad = [(k + 1, " ".join(f"{w}###" for w in t.split())) for k, t in good]
    spark.createDataFrame([*good, *bad, (9001, None), (9002, "")], "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(k, int(k % 2 == 0)) for k, _ in [*good, *bad]], "doc_id long, quality int").write.parquet(f"{tmp_path}/labels.parquet")
    got = {r.doc_id: r for r in registry.QUERIES["op1_quality"](spark, str(tmp_path)).collect()}
    assert len(got) == 402 and all(0 <= r.score <= 1 for r in got.values())
    assert all(r.held_out == (zlib.crc32(str(i).encode()) % 5 == 0) for i, r in got.items())
    assert np.mean([got[i].predicted == (i % 2 == 0) for i in got if i < 9000 and got[i].held_out]) > 0.98


def test_interactions_are_found():
    r = np.random.default_rng(3)
    x = r.random((3000, 3)).astype(np.float32)
    y = ((x[:, 0] > 0.5) ^ (x[:, 1] > 0.5)).astype(float)
    model = quality_classifier.fit(x, y)
    assert {model.pairs[0][0], model.pairs[0][1]} == {0, 1} and np.mean((model.score(x) > 0.5) == y) > 0.9

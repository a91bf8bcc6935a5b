"""Rows that share an id, names that clash, damaged stores, long and marked texts: each against brute force."""

import math
import random
import re
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from placegraph.llm import language, line_dedup, ngram_join, packing, postings, quality, secrets, sentencepiece, sharding, token_store, topk
from placegraph.llm.encoder import Encoder
from placegraph.llm.queries import tokenizer_path
from placegraph.llm.textkit import SpanTable, short_keys
from placegraph.session import Scratch
from tests.llm.test_operators import brute_classes, distance

CLASHING = "row long, row_ long, slot int, shard string, drops string, _of long, file string, _file string, node long, root long, picked int, grp long, asked string"
PROSE = "the tall tree by the river had seen many quiet winters before this one came along".split()


def words(rng, n):
    return " ".join(rng.choice(PROSE) + str(rng.randrange(50)) for _ in range(n))


@pytest.fixture(scope="module")
def clashing(spark):
    """Rows that share ids, with and without equal texts, and columns named as the operators name theirs."""
    rng = random.Random(9)
    a, b, c = (words(rng, 30) for _ in range(3))
    rows = [(1, a + "\nline that both of them hold here"), (1, b + "\nline that both of them hold here\nonly the second has this one"), (1, "tiny"), (2, a + "\nline that both of them hold here"), (2, c), (2, c), (None, a), (3, None), (4, "")]
    extra = (7, 8, 9, "sh", "dr", 10, "f", "g", 11, 12, 13, 14, "as")
    return spark.createDataFrame([(i, t, "en", "s", None if t is None else len(t), *extra) for i, t in rows], f"doc_id long, text string, lang string, source string, n_chars long, {CLASHING}").repartition(2).cache()


def texts_of(df):
    return sorted(((r["doc_id"], r["text"]) for r in df.collect()), key=repr)


def test_extra_columns_keep_their_values(spark, clashing):
    extra = [f.split()[0] for f in CLASHING.split(", ")]
    for out in (sharding.placed(clashing, "doc_id", ["a", "b"], 101), line_dedup.without_repeated_lines(clashing), quality.keep_good(clashing), ngram_join.keep_one_of_each(clashing), secrets.without_secrets(clashing)):
        assert {tuple(r[c] for c in extra) for r in out.collect()} == {(7, 8, 9, "sh", "dr", 10, "f", "g", 11, 12, 13, 14, "as")}
    out = sharding.placed(clashing, "doc_id", ["a", "b"], 101)
    assert out.columns == [*clashing.columns, "slot_", "shard_"] and out.where("shard_ is null").count() == 0
    path = Scratch(spark).path()
    sharding.write_sharded(clashing, "doc_id", ["a", "b"], path, 2, 101)
    back = spark.read.parquet(path)
    assert back.count() == clashing.count() and back.select("doc_id", "shard_").exceptAll(out.select("doc_id", "shard_")).count() == 0


def test_rows_of_one_id_are_documents_of_their_own(clashing):
    texts = {t for _, t in texts_of(clashing)}
    kept = [r["text"] for r in line_dedup.without_repeated_lines(clashing.where("doc_id is not null"), drop_emptied=False).collect() if r["text"]]
    assert sum("line that both of them hold here" in t for t in kept) == 1 and sum("only the second has this one" in t for t in kept) == 1 and "tiny" in kept
    assert [t for _, t in texts_of(quality.keep_good(clashing)) if t in (None, "", "tiny")] == []
    assert {t for _, t in texts_of(quality.keep_good(clashing))} == texts - {None, "", "tiny"}
    one = texts_of(ngram_join.keep_one_of_each(clashing.where("doc_id is not null")))
    assert {t for _, t in one} == texts - {t for i, t in texts_of(clashing) if i is None} and len(one) == len({t for _, t in one})
    classes = sorted((r["doc_id"], r["n_shingles"], r["component_id"]) for r in ngram_join.ngram_jaccard_classes(clashing).collect() if r["doc_id"] is not None)
    assert classes == brute_classes([x for x in texts_of(clashing) if x[0] is not None])


def test_line_dedup_of_repeated_ids_against_brute_force(spark, monkeypatch):
    monkeypatch.setattr(line_dedup, "HOT_PLACES", 3)
    monkeypatch.setattr(line_dedup, "HOT_PART", 1 << 30)
    rng = random.Random(12)
    lines = ["".join(rng.choice("abcdefgh") for _ in range(rng.randint(20, 30))) for _ in range(25)]
    rows = [(rng.randrange(8), "\n".join(rng.choice(lines) + rng.choice(["", "", "X", "YY"]) for _ in range(rng.randint(1, 4)))) for _ in range(50)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    order = {(r["doc_id"], r["text"]): r["k"] for r in df.select("doc_id", "text", F.xxhash64("doc_id", "text").alias("k")).collect()}
    want, seen = {}, []
    for d, t in sorted(set(rows), key=lambda x: (x[0], order[x])):
        kept = []
        for x in t.split("\n"):
            if not any(abs(len(x) - len(y)) <= 2 and distance(x, y) <= 2 for y in seen):
                kept.append(x)
            seen.append(x)
        want[d, t] = "\n".join(kept)
    got = texts_of(line_dedup.without_repeated_lines(df, drop_emptied=False))
    assert got == sorted(((d, want[d, t]) for d, t in rows), key=repr)


# 1
def test_topk_of_repeated_ids(spark):
    rng = np.random.default_rng(3)
    rows = [(int(i), [float(x) for x in rng.normal(size=5).round(2)]) for i in rng.integers(0, 6, 40) * 50]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").repartition(3)
    want = []
    ints = [[math.floor(1024 * x) for x in v] for _, v in rows]
    for q, (i, _) in enumerate(rows):
        if i % 100 == 0:
            scored = sorted((-sum(a * b for a, b in zip(ints[q], ints[c], strict=True)), rows[c][0]) for c in range(len(rows)) if c != q)[:4]
            want += [(i, r + 1, j, -s) for r, (s, j) in enumerate(scored)]
    got = [tuple(r) for r in topk.top_k(df, F.col("vec_id") % 100 == 0, 4).select("query_id", "rank", "vec_id", "score").collect()]
    assert sorted(got) == sorted(want)


def test_topk_accumulates_in_every_kind_of_integer():
    rng = np.random.default_rng(4)
    for size in (1, 1e4, 1e10):
        q, v = rng.normal(size=(7, 6)) * size, rng.normal(size=(9, 4)) * size
        q[:, 1], v[2:, 2], v[:, 0] = 0, 0, np.round(v[:, 0])
        a, b = topk.integers(q, v, 1024)
        exact = [[max(-(2**63), min(2**63 - 1, sum(int(x) * int(y) for x, y in zip(r, c, strict=False)))) for c in np.floor(v * 1024)] for r in np.floor(q * 1024)]
        assert topk.accumulate(a, b).tolist() == exact, size


# 2
@pytest.fixture
def store(spark):
    rng = random.Random(6)
    path = Scratch(spark).path()
    rows = [(i, words(rng, rng.randint(1, 1500))) for i in range(24)]
    token_store.write_store(spark.createDataFrame(rows, "doc_id long, text string").repartition(3), path, tokenizer_path("byte_bpe_50k.json"))
    assert token_store.read_digests(spark, path).count() == 24
    return path


def rewritten(spark, path, table, change):
    df = spark.read.parquet(f"{path}/{table}").toPandas()
    schema = spark.read.parquet(f"{path}/{table}").schema
    df = change(df)
    spark.createDataFrame([tuple(None if x is None else x.tolist() if hasattr(x, "tolist") else x for x in r) for r in df.itertuples(index=False)], schema).write.mode("overwrite").parquet(f"{path}/{table}")


def swapped_chunks(df):
    df = df.sort_values("doc_id").reset_index(drop=True)
    for c in ("root", "chunks", "n_tokens"):
        df.at[0, c], df.at[1, c] = df.at[1, c], df.at[0, c]
    return df


@pytest.mark.parametrize("table,change", [
    ("recipes", lambda df: df[df["part"] != df["part"].min()]), ("recipes", lambda df: df.iloc[1:]), ("recipes", swapped_chunks),
    ("manifest", lambda df: df.assign(documents=df["documents"] + 1)), ("manifest", lambda df: df[df["part"] != df["part"].max()]),
    ("head", lambda df: df.assign(ids=df["ids"] - 1)), ("recipes", lambda df: df.assign(start=df["start"] + 1)),
])
def test_damaged_tables_are_noticed(spark, store, table, change):
    rewritten(spark, store, table, change)
    for read in (token_store.read_documents, token_store.read_digests):
        with pytest.raises(Exception, match="match"):
            read(spark, store).collect()


def test_damaged_chunk_is_noticed(spark, store):
    path = f"{store}/store/kind=chunk"
    chunks = spark.read.parquet(path)
    bad = chunks.withColumn("ids", F.when(F.row_number().over(__import__("pyspark").sql.Window.orderBy("hash")) == 1, F.concat(F.substring("ids", 1, 2), F.col("ids"))).otherwise(F.col("ids")))
    rows, schema = bad.collect(), chunks.schema
    spark.createDataFrame(rows, schema).write.mode("overwrite").parquet(path)
    for read in (token_store.read_documents, token_store.read_digests):
        with pytest.raises(Exception, match="match"):
            read(spark, store).collect()


def test_store_of_a_large_vocabulary(spark, tmp_path):
    from tokenizers import Tokenizer, models, pre_tokenizers

    t = Tokenizer(models.WordLevel({f"w{i}": i for i in range(70_000)}, unk_token="w0"))
    t.pre_tokenizer = pre_tokenizers.WhitespaceSplit()
    t.save(str(tmp_path / "large.json"))
    rng = random.Random(8)
    ids = {d: [rng.randrange(70_000) for _ in range(n)] for d, n in enumerate((0, 1, 500, 9000))}
    df = spark.createDataFrame([(d, " ".join(f"w{i}" for i in x)) for d, x in ids.items()], "doc_id long, text string")
    path = Scratch(spark).path()
    token_store.write_store(df, path, str(tmp_path / "large.json"), None, 69_999)
    assert {r["doc_id"]: r["ids"] for r in token_store.read_documents(spark, path).collect()} == {d: [*x, 69_999] for d, x in ids.items()}
    digests = {r["doc_id"]: r["ids_crc32"] for r in token_store.read_digests(spark, path).collect()}
    assert digests == {d: zlib.crc32(np.array([*x, 69_999], "<u4").tobytes()) for d, x in ids.items()}


def test_cut_points_do_not_depend_on_neighbours():
    rng = np.random.default_rng(2)
    parts = [rng.integers(0, 50_000, n).astype("<u2") for n in (1, 5000, 127, 128, 20_000, 129, 3)]
    at = np.concatenate(([0], np.cumsum([len(p) for p in parts])))
    together = token_store.all_cut_points(np.concatenate(parts), at)
    assert [[x - a for x in ends] for ends, a in zip(together, at, strict=False)] == [token_store.cut_points(p) for p in parts]


# encoder
def test_encoder_on_awkward_texts():
    rng = random.Random(1)
    atoms = ["a", "B", "don't", "'s", "'re", "'ll", "'", "''", " ", "  ", "\n", "\t", "\r\n", "9", "12", "_", "-", "é", "Ñandú", "ß", "'S", "x'd", "…", "½", "<|endoftext|>", "\xa0", "×", "İ", "0", " 0 ", "Ω", "日本", "z" * 70, "\x1c", "\x00", "ȿ", "ɏ"]
    texts = ["".join(rng.choice(atoms) for _ in range(rng.randint(0, 12))) for _ in range(3000)]
    for name, split in (("byte_bpe_50k.json", "byte"), ("word_bpe_49k.json", "word")):
        e = Encoder(tokenizer_path(name), split, most=300)
        for lo in range(0, len(texts), 500):
            part = texts[lo : lo + 500]
            assert [np.frombuffer(x, e.dtype).tolist() for x in e.encode(part)] == [x.ids for x in e.library.encode_batch(part, add_special_tokens=False)]


def test_span_table_is_a_map():
    rng = np.random.default_rng(5)
    t, want = SpanTable(600, np.dtype("<i4")), {}
    for _ in range(30):
        keys = rng.integers(0, 900, 200).astype(np.uint64) * np.uint64(1 << 40)  # all meet in the same slots
        make = lambda rows, keys=keys: (np.repeat(keys[rows] >> np.uint64(40), (keys[rows] >> np.uint64(40)).astype(np.int64) % 4).astype(np.int32), (keys[rows] >> np.uint64(40)).astype(np.int64) % 4)
        ids, sizes = t.resolve(keys, keys > 0, np.zeros(len(keys), bool), np.zeros(0, np.int32), make)
        want = [int(k) >> 40 for k in keys for _ in range((int(k) >> 40) % 4)]
        assert ids.tolist() == want and t.n <= 600
    raw = b"abc abd " + b"x" * 63 + b" " + b"x" * 64 + b" abc"
    spans = [(m.start(), m.end()) for m in re.finditer(rb"\S+", raw)]
    k = short_keys(raw, *(np.array(x) for x in zip(*spans, strict=True))).tolist()
    assert k[0] == k[-1] and len(set(k)) == 4


# 5
def test_language_training_step_by_step():
    """The learner against a plain one of one coordinate at a time, and the temperature against a finer search."""
    texts = ["aab ba", "bba", "abba ab", "cc ca", "acc c", "bcab", "ca cab"] * 3
    labels = ["x", "x", "x", "y", "y", "z", "z"] * 3
    hold = [False] * 14 + [True] * 7
    model = language.fit(texts, labels, hold)
    rows = []
    for t, y, h in zip(texts, labels, hold, strict=True):
        if not h:
            f, _ = language.grams([t])
            rows.append(({u: sum(f == u) / len(f) for u in set(f.tolist())}, "xyz".index(y)))
    df = {}
    for r, _ in rows:
        for u in r:
            df[u] = df.get(u, 0) + 1
    idf = {u: math.log((1 + len(rows)) / (1 + n)) + 1 for u, n in df.items()}
    z, n = {}, {}

    def weight(u, k):
        l1 = 0.0 if u == "bias" else language.L1
        v = z.get((u, k), 0.0)
        return 0.0 if abs(v) <= l1 else -(v - math.copysign(l1, v)) / ((language.BETA + math.sqrt(n.get((u, k), 0.0))) / language.ALPHA + language.L2)

    rng = np.random.default_rng(7)
    for _ in range(language.PASSES):
        for i in rng.permutation(len(rows)):
            x = {u: v * idf[u] for u, v in rows[i][0].items()} | {"bias": 0.1}
            w = {(u, k): weight(u, k) for u in x for k in range(3)}
            s = [sum(x[u] * w[u, k] for u in x) for k in range(3)]
            p = [math.exp(a) / sum(math.exp(b) for b in s) for a in s]
            for u, v in x.items():
                for k in range(3):
                    g = v * (p[k] - (k == rows[i][1]))
                    old = n.get((u, k), 0.0)
                    z[u, k] = z.get((u, k), 0.0) + g - (math.sqrt(old + g * g) - math.sqrt(old)) / language.ALPHA * w[u, k]
                    n[u, k] = old + g * g
    for u in idf:
        assert np.allclose(model.weights[u], [weight(u, k) * idf[u] for k in range(3)], atol=1e-5)
    assert np.allclose(model.bias, [0.1 * weight("bias", k) for k in range(3)], atol=1e-9)
    held = [i for i, h in enumerate(hold) if h]
    s = model.logits([texts[i] for i in held])

    def loss(t):
        v = s / t
        return -np.mean([v[j, "xyz".index(labels[i])] - np.log(np.exp(v[j]).sum()) for j, i in enumerate(held)])

    assert loss(model.temperature) <= min(loss(t) for t in np.geomspace(0.02, 20, 121)) + 1e-9
    assert (model.weights == 0).any()


def test_language_sample_has_rare_languages(spark):
    rows = [(i, f"text {i} of a common kind", f"l{i % 12:02d}") for i in range(3000)] + [(10_000 + i, f"seltener satz {i}", "rare") for i in range(7)] + [(None, "same row again", "null")] * 500
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string").repartition(4)
    picked = language.training_rows(df, F.lit(True), per_language=20, most=140)
    by = {}
    for _, x, _ in picked:
        by[x] = by.get(x, 0) + 1
    assert by == {f"l{i:02d}": 10 for i in range(12)} | {"rare": 7, "null": 10}
    assert len(language.training_rows(df, F.lit(True), 20, 5)) == 5
    assert {len(t) for t, _, _ in language.training_rows(df, F.lit(True), longest=16)} <= {14, 15, 16}


# 8
def test_novel_spans_of_a_whole_table(spark):
    """All spans of every text against a plain reading of the rules."""
    import zstandard

    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    rng = random.Random(11)
    key = lambda n, kind: "".join(rng.choice(kind) for _ in range(n))
    b62 = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789"
    more = [(10**6 + i, f"{words(rng, 20)}\nAuthorization: Bearer {key(n, b62)} and session {words(rng, 3).replace(' ', '_')}_{words(rng, 2).replace(' ', '.')}\n{words(rng, 9)} {key(20, b62)}") for i, n in enumerate((15, 16, 24, 300, 5000) * 6)]
    docs = docs.select("doc_id", "text").unionByName(spark.createDataFrame(more, "doc_id long, text string")).repartition(3)
    texts = {r["doc_id"]: r["text"] or "" for r in docs.collect()}
    sensitive = re.compile(r"(?ai)(passw(or)?d|passphrase|pwd|secret|token|(api|access|private)[_-]?key|credential|bearer|authorization|auth|signature|salt|session)[^\n]{0,48}?[\s:='\"(]$")
    found, counts = {}, {}
    for d, t in texts.items():
        found[d] = [m.span() for m in re.finditer(r"[A-Za-z0-9+/_=.-]+", t) if len(m[0]) >= 16 and sensitive.search(t[max(0, m.start() - 64) : m.start()].split("\n")[-1])]
        for a, b in found[d]:
            for w in set(re.findall("[A-Za-z][a-z]{3,23}", t[max(0, a - 256) : b + 256])):
                counts[w] = counts.get(w, 0) + 1
    known = sorted((w for w, n in counts.items() if n >= 3), key=lambda w: (-counts[w], w))[:4096]
    assert secrets.known_words(docs) == known[::-1]
    primed = zstandard.ZstdCompressionDict(" ".join([*known[::-1], secrets.IDENTIFIERS]).encode(), dict_type=zstandard.DICT_TYPE_RAWCONTENT)
    primed.precompute_compress(level=6)
    squeeze = zstandard.ZstdCompressor(level=6, dict_data=primed, write_content_size=False, write_checksum=False)
    got = {r["doc_id"]: r for r in secrets.secret_spans(docs).collect()}
    n = 0
    for d, t in texts.items():
        base = secrets.base_spans(t)
        novel = []
        for a, b in found[d]:
            if not any(x <= a and b <= y for x, _, y in base):
                around = t[max(0, a - 256) : a], t[b : b + 256]
                gain = len(squeeze.compress((around[0] + t[a:b] + around[1]).encode())) - len(squeeze.compress("".join(around).encode()))
                if gain / (b - a) >= secrets.RATIO:
                    novel.append((a, 3, b))
        assert got[d]["spans"] == secrets.written(sorted(base + novel)), d
        assert (got[d]["n_assign"], got[d]["n_access"], got[d]["n_hex"], got[d]["n_novel"]) == (*([k for _, k, _ in base].count(i) for i in range(3)), len(novel))
        n += len(novel)
    assert n >= 24


# 10
def test_marked_and_odd_texts_come_back():
    m = sentencepiece.pieces(tokenizer_path("piece_bpe_32k.model"))
    mark = sentencepiece.MARK
    rng = random.Random(3)
    atoms = [mark, "﷐", "a", " ", "  ", "word", "\x00", "\n", "é", "日本", "😀", "x" * 80, " the", ".", "\t"]
    texts = [mark + "﷐", f"a{mark}b﷐c", "", " ", mark, *("".join(rng.choice(atoms) for _ in range(rng.randint(0, 9))) for _ in range(600)), "no-space" * 200]
    ids, at = m.flat([t.encode() for t in texts])
    assert [x.decode() for x in m.texts(ids, at)] == texts
    assert [ids[x:y].tolist() for x, y in zip(at.tolist(), at[1:].tolist(), strict=False)] == [np.frombuffer(m.encode(t), "<i4").tolist() for t in texts]
    again, _ = m.flat([t.encode() for t in texts])  # now from the memory
    assert again.tolist() == ids.tolist() and all(m.decode(m.encode(t)) == t for t in texts)


def test_viterbi_together_equals_alone():
    m = sentencepiece.pieces(tokenizer_path("piece_bpe_32k.model"))
    rng = random.Random(7)
    atoms = ["a", "b", "th", "ing", "é", "ß", "日", "😀", "0", "-", sentencepiece.MARK, "er", "qx"]
    texts = ["".join(rng.choice(atoms) for _ in range(rng.randint(1, 20))) for _ in range(800)]
    ids, sizes = m.together([t.encode() for t in texts])
    assert ids.tolist() == [i for t in texts for i in m.viterbi(t)] and sizes.sum() == len(ids)


# pipeline
def test_pipeline_packs_what_brute_force_leaves(spark, tmp_path):
    """Every stage by brute force on a small corpus, to the last token."""
    import corpus_pipeline as C

    rng = random.Random(21)
    lines = [words(rng, 12) for _ in range(30)]
    rows = []
    for i in range(60):
        own = [words(rng, 14) for _ in range(rng.randint(1, 4))] + [rng.choice(lines) for _ in range(rng.randint(0, 2))]
        rows.append((i, "\n".join(own), "en" if i % 3 else "de", "web", 0))
    rows += [(100, rows[5][1], "en", "web", 0), (101, rows[6][1].replace("0", "1", 1), "en", "web", 0), (102, "short one", "en", "web", 0), (103, "spam spam spam spam " * 30, "en", "web", 0), (104, None, None, None, None)]
    rows += [(105, words(rng, 20) + "\npassword = 'Zk3v9Qx7Lm2Rt8Wp4Yb6' " + words(rng, 12), "en", "web", 0)]
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").coalesce(2).write.parquet(str(tmp_path / "documents.parquet"))
    judged = {r["doc_id"]: r["kept"] for r in quality.judged(spark.read.parquet(str(tmp_path / "documents.parquet"))).collect()}
    assert not any(judged[i] for i in (102, 103, 104))
    docs = [(i, t) for i, t, *_ in rows if judged[i]]
    cut, seen = [], []
    for i, t in docs:
        kept = []
        for x in t.split("\n"):
            y = x.strip(line_dedup.BLANK)
            if len(y) < 20 or not any(abs(len(y) - len(z)) <= 2 and distance(y, z) <= 2 for z in seen):
                kept.append(x)
            if len(y) >= 20:
                seen.append(y)
        if "\n".join(kept).strip(line_dedup.BLANK + "\n"):
            cut.append((i, "\n".join(kept)))
    firsts = {c for _, _, c in brute_classes(cut)}
    left = [(i, t) for i, t in cut if i in firsts]
    novelty = secrets.Novelty(secrets.known_words(spark.createDataFrame(left, "doc_id long, text string")))
    enc = Encoder(tokenizer_path("word_bpe_49k.json"))
    want = {i: [*enc.library.encode(secrets.redacted(t, novelty), add_special_tokens=False).ids, 1] for i, t in left}
    pieces = C.run(spark, str(tmp_path)).collect()
    assert {r["doc_id"] for r in pieces} == set(want) and 105 in want and "Zk3v9Qx7" not in secrets.redacted(dict(left)[105], novelty)
    for r in pieces:
        ids = want[r["doc_id"]]
        assert r["doc_tokens"] == len(ids) and r["ids_crc32"] == zlib.crc32(np.array(ids[r["start"] : r["start"] + r["length"]], "<u4").tobytes())
    assert sum(r["length"] for r in pieces) == sum(map(len, want.values()))


def test_packed_ids_are_the_library_s(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    library = Encoder(tokenizer_path("word_bpe_49k.json")).library
    want = {r["doc_id"]: [*library.encode(r["text"] or "", add_special_tokens=False).ids, 1] for r in docs.collect()}
    for r in packing.packed(docs, tokenizer_path("word_bpe_49k.json")).collect():
        ids = want[r["doc_id"]][r["start"] : r["start"] + r["length"]]
        assert r["doc_tokens"] == len(want[r["doc_id"]]) and r["ids_crc32"] == zlib.crc32(np.array(ids, "<u4").tobytes())


def test_candidate_lines_do_not_grow_together(monkeypatch):
    """Lines that share segments alone are no candidates, near lines always are: in short lists, in dealt ones and in chained ones."""
    alphabet, rng = "abcdefghijklmnopqrstuvwxyzäß☃", random.Random(3)
    lines = ["".join(rng.choices(alphabet, k=24)) + "same end" * 2 for _ in range(60)]
    near = [(k, len(lines) + k) for k in range(20)]
    lines += ["".join(rng.choices(alphabet, k=1)) + x[2:] for x in lines[:20]]  # a substitution and a deletion
    chars = np.frombuffer("".join(lines).encode("utf-32-le"), np.uint32)
    starts = np.cumsum([0, *map(len, lines)])[:-1]
    sign = line_dedup.signatures(chars, starts)
    table = {"keys": [np.full(len(lines), 7, np.uint64).tobytes()], "nodes": [np.arange(len(lines)).tobytes()], "sizes": [(sign << 1 | 1).tobytes()]}
    for longest in (2048, 30, 1):
        monkeypatch.setattr(postings, "LONG", longest)
        pairs = postings.near_pairs(4)(pa.table(table))
        root = list(range(len(lines)))
        for a, b in zip(pairs.column("src").to_pylist(), pairs.column("dst").to_pylist(), strict=True):
            root[b] = a  # a forest: each node hangs on its root
        assert all(root[a] == root[b] for a, b in near)
        assert longest == 1 or max(Counter(root).values()) < 30  # a chain of the list holds all of them


def test_line_numbers_reach_their_rows_by_array_and_by_join(spark, monkeypatch):
    text = ["one line of some length\nanother line of some length\none line of some length", "another line of some length!\nq", None, "a line that nobody repeats", ""]
    docs = spark.createDataFrame([*enumerate(text), (None, text[0])], "doc_id long, text string")
    left = []
    for most in (line_dedup.MOST_BROADCAST, 0):
        monkeypatch.setattr(line_dedup, "MOST_BROADCAST", most)
        left.append(sorted(map(tuple, line_dedup.without_repeated_lines(docs, drop_emptied=False).collect()), key=repr))
    assert left[0] == left[1]
    assert dict(left[0]) | {None: 0} == {0: "one line of some length\nanother line of some length", 1: "q", 2: None, 3: text[3], 4: "", None: 0}


def test_candidate_documents_do_not_grow_together(monkeypatch):
    """Sets that share a few first keys are no candidates; sets that link are joined, by counted pairs or by chains."""
    draw, percent = np.random.default_rng(3), 75
    base = [np.sort(draw.choice(1 << 40, n, replace=False).astype(np.uint64)) for n in [*draw.integers(60, 76, 60), *draw.integers(4, 13, 20)]]
    sets = list(base)
    for i, s in enumerate(base):
        sets.append(np.union1d(s, base[i - 1][:2]))  # a few keys of another one, the first in the order
        sets.append(np.delete(s, draw.integers(0, len(s), max(1, len(s) // 9))))
    need = lambda a, b: -(-percent * (len(a) + len(b)) // (100 + percent))
    linked = {(i, j) for i in range(len(sets)) for j in range(i) if len(np.intersect1d(sets[i], sets[j])) >= need(sets[i], sets[j])}
    assert len(linked) > 60
    out = []
    for short in ((256, 32), (2, 2)):
        monkeypatch.setattr(postings, "SHORT", short)
        packer = postings.Packer(1)
        for i, s in enumerate(sets):
            keep = len(s) - postings.share_needed(len(s), percent) + 1
            for _ in range(2):  # as if two tasks had sent it
                assert not list(packer.add(s[:keep], np.full(keep, i), np.full(keep, len(s))))
        rows = pa.Table.from_batches(postings.counted_pairs(percent)(packer.flush())).to_pandas().groupby(["src", "dst"]).agg({"c": "sum", "least": "min"}).reset_index()
        kept = rows[rows.c >= rows.least]
        tree = postings.forest(kept[["src", "dst"]].to_numpy())
        root = dict(zip(tree[:, 1].tolist(), tree[:, 0].tolist(), strict=True))
        assert all(root.get(i, i) == root.get(j, j) for i, j in linked)
        out.append(max(np.bincount([root.get(i, i) for i in range(len(sets))])))
    assert out[0] < 20 and out[1] > 100  # what was chained before grows together

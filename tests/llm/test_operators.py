"""Training-data operators on a small table of awkward rows, against brute force."""

import hashlib
import math
import random
import zlib
from fractions import Fraction

import numpy as np
import pyarrow as pa
from skewgraph import _tokenizer_assets
import pytest
from pyspark.sql import functions as F

from skewgraph.llm import byte_bpe, chat_format, common, language_id, ngram_join, source_mix, spot_signatures, threshold_search, token_count, token_store, toxicity

rng = random.Random(7)
WORDS = [w + x for w in ("the", "of", "and", "river", "stone", "quiet", "lamp", "under", "seven") for x in ("", "er", "ing", "Ly")]


def prose(n):
    return " ".join(rng.choice(WORDS) for _ in range(n)) + "."


BASE = prose(120)
NEAR = BASE.replace(BASE.split()[60], "changed", 1)
TEXTS = [
    BASE, BASE, NEAR, None, "", "   \n\t ", "one", "one two three", "ONE two three", "é́ É ß ſ K", "a\x1cb c d", "日本語のテキスト。二番目の文。",
    "x" * 3000, "=-" * 700, "don't stop <|endoftext|> it's 1234 5", prose(4000), "tab\tand\nnew\r\nline  two   spaces ", "🙂🙃 🙂", prose(30), prose(31), prose(500), BASE + " " + prose(3),
]
ROWS = [(i, t, ("en", "de", None)[i % 3], (None, "b", "a")[i % 3], 0 if t is None else len(t)) for i, t in enumerate(TEXTS)]
ROWS += [(0, BASE, "en", None, len(BASE)), (None, "no id", "en", "a", 5)]
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="module")
def docs(spark):
    common.reach(spark)
    return spark.createDataFrame([(*r, "x") for r in ROWS], SCHEMA + ", `__n` string").repartition(3)


@pytest.fixture(scope="module")
def nothing(spark):
    return spark.createDataFrame([], SCHEMA)


def test_token_store(spark, docs, nothing, tmp_path):
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("word_bpe_49k.json")
    lib = Tokenizer.from_file(path)
    store = f"file://{tmp_path}/store"
    token_store.write_store(docs, store, path, 2)
    got = sorted(token_store.read_digests(spark, store).collect(), key=lambda r: r.start)
    at = 0
    want = {}
    for i, t, *_ in ROWS:
        want.setdefault(i, []).append([*lib.encode(t or "", add_special_tokens=False).ids, 2])
    assert [r.doc_id for r in got] == sorted([r[0] for r in ROWS], key=lambda i: -1 if i is None else i)
    for r in got:
        assert r.start == at
        at += r.n_tokens
        assert (r.n_tokens, r.ids_crc32) in [(len(x), zlib.crc32(np.array(x, "<u4").tobytes())) for x in want[r.doc_id]]
    rebuilt = token_store.read_documents(spark, store).collect()
    assert len(rebuilt) == len(ROWS) and all(list(r.ids) in want[r.doc_id] for r in rebuilt)
    assert all(r.ok for r in token_store.verify_store(spark, store).collect())
    damage(spark, store, "recipes", F.concat(F.substring("keys", 17, 1 << 20), F.substring("keys", 1, 16)), "keys")
    with pytest.raises(ValueError, match="manifest"):
        token_store.read_digests(spark, store)
    token_store.write_store(docs, store + "2", path, 2)
    damage(spark, store + "2", "chunks", F.concat(F.col("payload"), F.substring("payload", 1, 2)), "payload")
    with pytest.raises(Exception, match="is damaged"):
        token_store.read_digests(spark, store + "2").collect()
    token_store.write_store(nothing, f"file://{tmp_path}/none", path, 2)
    assert token_store.read_digests(spark, f"file://{tmp_path}/none").count() == 0


def damage(spark, store, name, value, column):
    """Rewrites one table of a store with another value in the rows where that changes it."""
    df = spark.read.parquet(f"{store}/{name}")
    df.withColumn(column, F.when(F.length(column) > 16, value).otherwise(F.col(column))).write.parquet(f"{store}/new")
    new = spark.read.parquet(f"{store}/new")
    new.write.mode("overwrite").parquet(f"{store}/{name}")


def test_chunks_follow_content():
    ids = np.random.default_rng(1).integers(0, 49000, 5000)
    other = np.concatenate([np.random.default_rng(2).integers(0, 49000, 333), ids])
    names = lambda x: {x[a:b].tobytes() for a, b in zip(*(lambda e: ([0, *e[:-1]], e))(np.cumsum(token_store.chunk_sizes(len(x), token_store.cut_points(x).tolist())).tolist()), strict=True)}
    assert len(names(ids) & names(other)) > 0.7 * len(names(ids))
    assert token_store.merkle_root([b"a", b"b"]) != token_store.merkle_root([b"b", b"a"])


def test_token_count(docs, nothing):
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    lib = Tokenizer.from_file(path)
    got = sorted((-1 if r.doc_id is None else r.doc_id, r.n_bytes, r.n_tokens, r.over_limit) for r in token_count.count_tokens(docs, path).collect())
    n = lambda t: len(lib.encode(t or "", add_special_tokens=False))
    assert got == sorted((-1 if i is None else i, len((t or "").encode()), n(t), n(t) > 512) for i, t, *_ in ROWS)
    assert token_count.count_tokens(nothing, path).count() == 0
    model = _tokenizer_assets.path("piece_bpe_32k.model")
    assert token_count.count_tokens(docs, model).where("doc_id = 4").first().n_tokens == 0


def test_byte_bpe(docs, nothing):
    import tiktoken

    path = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")
    lib = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=byte_bpe.read_ranks(path), special_tokens={})
    want = sorted((-1 if i is None else i, hashlib.sha256(np.array(lib.encode_ordinary(t or ""), "<u4").tobytes()).hexdigest(), hashlib.sha256((t or "").encode()).hexdigest()) for i, t, *_ in ROWS)
    got = sorted((-1 if r.doc_id is None else r.doc_id, r.ids_sha256, r.decoded_sha256) for r in byte_bpe.of_documents(docs).collect())
    assert got == want
    assert byte_bpe.of_documents(nothing).count() == 0
    encoded = byte_bpe.encode(docs, path, _tokenizer_assets.PATTERN)
    back = {r.doc_id: bytes(r.bytes) for r in byte_bpe.decode(encoded, path, _tokenizer_assets.PATTERN).where("doc_id > 0").collect()}
    assert all(back[i] == (t or "").encode() for i, t, *_ in ROWS if i)


def test_byte_bpe_of_long_words(monkeypatch):
    """Steps that contract many pairs at once give the library's ids."""
    import tiktoken

    path = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")
    lib = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=byte_bpe.read_ranks(path), special_tokens={})
    coder, r = byte_bpe.Coder(path, _tokenizer_assets.PATTERN), random.Random(4)
    cases = ["".join(r.choices("abcdefghijklmnopqrstuvwxyz", k=60_000)), "x" * 100_001, "=-" * 50_000]
    ids, sizes = coder.encode(pa.array(cases))
    assert coder.decode(ids, sizes) == [c.encode() for c in cases]
    assert [ids[e - n : e].tolist() for n, e in zip(sizes, np.cumsum(sizes), strict=True)] == [lib.encode_ordinary(c) for c in cases]
    monkeypatch.setattr(byte_bpe, "LONG_WORD", 3)
    cases = ["".join(r.choices(letters, k=r.randint(4, 300))) for letters in ("ab", "thein", "=-", "aéß", "x", "aeiouxyz", "erstionth") for _ in range(12)]
    ids, sizes = coder.encode(pa.array(cases))
    assert [ids[e - n : e].tolist() for n, e in zip(sizes, np.cumsum(sizes), strict=True)] == [lib.encode_ordinary(c) for c in cases]


def test_safe_chunks_and_remembered():
    texts = ["a\x1cb c d", "a  b \u3000c é x  y\n\n z\t\t.", None, "", "  ", "x\x7f y", "plain words  here"]
    pieces, many = common.safe_chunks(pa.array(["skipped", *texts])[1:])
    at = np.cumsum([0, *many])
    assert ["".join(pieces.to_pylist()[a:b]) for a, b in zip(at[:-1], at[1:], strict=True)] == [t or "" for t in texts]
    assert pieces.to_pylist()[-4:] == ["x\x7f y", "plain", " words", "  here"]
    memo, asked = common.Remembered("<i4", 4, longest=3), []

    def find(new):
        asked.append(sorted(new))
        new = sorted(new, reverse=True)
        return new, np.concatenate([np.arange(len(w), dtype=np.int32) for w in new]), np.array([len(w) for w in new])

    for names in (["a", "bb", "long one"], ["bb", "ccc", "long one"], ["dd", "ee", "ccc"], ["a", "ccc"]):
        flat, sizes, place = memo.look_up(pa.array(names), find)
        assert common.ragged(flat, sizes, place).tolist() == [k for n in names for k in range(len(n))] and sizes[place].tolist() == list(map(len, names))
    assert asked == [["a", "bb", "long one"], ["ccc", "long one"], ["dd", "ee"], ["a"]] and len(memo.known) <= 4


def test_threshold_search(spark):
    gen = np.random.default_rng(3)
    rows = [(i, [float(x) for x in gen.normal(size=8)]) for i in range(700)]
    rows += [(700, None), (701, []), (702, [1.0, None] + [0.0] * 6), (703, [float("nan")] * 8), (704, [float("inf")] * 8), (705, [1.0, 2.0]), (706, rows[3][1]), (800, [0.0] * 8)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").repartition(3)
    got = {(r.query_id, r["rank"]): (r.vec_id, r.score) for r in threshold_search.top_k(df, df.where("vec_id % 100 = 0")).collect()}
    good = {i: np.floor(1024 * np.array(v)).astype(int) for i, v in rows if v is not None and len(v) == 8 and all(x is not None and np.isfinite(x) for x in v)}
    want = {}
    for q in good:
        if q % 100 == 0:
            best = sorted((-int(good[q] @ v), i) for i, v in good.items() if i != q)[:10]
            want |= {(q, k + 1): (i, -s) for k, (s, i) in enumerate(best)}
    assert got == want
    assert threshold_search.top_k(df.where("false"), df.where("false")).count() == 0


def test_threshold_search_of_large_components_and_many_blocks(spark, monkeypatch):
    """Exact integers, scores at the ends of 64 bits, and blocks that hand on their k-th best."""
    gen = np.random.default_rng(5)
    scales = [1.0, 1e3, 1e9, 1e12, 1e30, 1e300]
    rows = [(i, [float(x) * scales[i % 6] for x in gen.normal(size=4)]) for i in range(240)] + [(1000, [1.7e308] * 4), (240, [0.0] * 4), (241, [-1e300] * 4)]
    monkeypatch.setattr(threshold_search, "BLOCK_ROWS", 16)
    monkeypatch.setattr(threshold_search, "QUERY_ROWS", 2)
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").repartition(2)
    whole = {i: [math.floor(Fraction(x * 1024)) for x in v] for i, v in rows if i != 1000}
    for k in (3, 10):
        got = {(r.query_id, r["rank"]): (r.vec_id, r.score) for r in threshold_search.top_k(df, df.where("vec_id % 40 = 0"), k).collect()}
        want = {}
        for q in (i for i in whole if i % 40 == 0):
            best = sorted((-min(max(sum(a * b for a, b in zip(whole[q], v, strict=True)), -(2**63)), 2**63 - 1), i) for i, v in whole.items() if i != q)[:k]
            want |= {(q, n + 1): (i, -s) for n, (s, i) in enumerate(best)}
        assert got == want


def test_toxicity(spark, nothing):
    rows = [(i, prose(60) + (" you vermolt vermoltish thing" if i % 5 == 0 else ""), int(i % 5 == 0)) for i in range(400)]
    d = spark.createDataFrame([(i, t) for i, t, _ in rows] + [(1000, None), (1001, ""), (1002, "a vermolten crowd, vermolt")], "doc_id long, text string")
    labels = spark.createDataFrame([(i, 1, y) for i, _, y in rows] + [(None, 1, 1), (5000, 0, 1)], "doc_id long, quality int, toxic int")
    got = {r.doc_id: r for r in toxicity.score(d, toxicity.fit(d, labels)).collect()}
    assert all(got[i].predicted == y for i, _, y in rows)
    assert got[1000].predicted == got[1001].predicted == 0 and got[1002].predicted == 1
    assert all(0 <= r.score <= 1 for r in got.values())
    clean = toxicity.clean(d, labels)
    assert clean.columns == d.columns and clean.count() == len(got) - sum(r.predicted for r in got.values())
    assert toxicity.score(nothing, toxicity.fit(nothing, labels.where("false"))).count() == 0


def test_toxicity_sample_keeps_the_share_of_classes(spark):
    many = 20_000
    d = spark.range(many).select(F.col("id").alias("doc_id"), F.lit("x").alias("text"))
    labels = spark.range(many).select(F.col("id").alias("doc_id"), (F.col("id") % 9 == 0).cast("int").alias("toxic"))
    for limit in (1_000, 4_000, 10 * many):
        n = {r.toxic: r["count"] for r in toxicity.training_rows(d, labels, limit).groupBy("toxic").count().collect()}
        assert n[1] / (n[0] + n[1]) == pytest.approx(1 / 9, rel=0.25) and n[0] + n[1] < 1.1 * limit
    usable = labels.where(~common.held_out(F.col("doc_id"))).count()
    assert n[0] + n[1] == usable


def test_language_id(spark, docs, nothing):
    en, de = ["the water under the bridge", "and then they went home"], ["das wasser unter der brücke", "und dann gingen sie nach hause"]
    rows = [(i, " ".join(rng.choices(en if i % 2 else de, k=6)), "en" if i % 2 else "de") for i in range(200)]
    d = spark.createDataFrame([*rows, (900, None, "en"), (901, "123 !!", None), (902, "the home", None)], "doc_id long, text string, lang string")
    model = language_id.fit(language_id.training_rows(d))
    got = {r.doc_id: r for r in language_id.identify(d, model).collect()}
    assert all(got[i].lang_pred == lang for i, _, lang in rows)
    assert got[900].lang_pred == got[901].lang_pred == "und" and not got[900].accepted and got[902].lang_pred == "en"
    assert language_id.accepted(d).columns == d.columns
    assert language_id.identify(nothing, language_id.fit(nothing)).count() == 0


def kneser_ney_by_dictionaries(words, order):
    """log2 probability of a word with its end, from the definition."""
    grams = {}
    for w, n in words.items():
        padded = chr(language_id.START) * (order - 1) + w + chr(language_id.END)
        for k in range(order - 1, len(padded)):
            g = padded[k - order + 1 : k + 1]
            grams[g] = grams.get(g, 0) + n
    alphabet = len({g[-1] for g in grams}) + 1
    levels = []
    for k in range(1, order + 1):
        if k == order:
            count = grams
        else:
            count = {}
            for wider in {g[order - k - 1 :] for g in grams}:
                count[wider[1:]] = count.get(wider[1:], 0) + 1
        ones, twos = (sum(c == x for c in count.values()) for x in (1, 2))
        levels.append((count, ones / (ones + 2 * twos) if ones and twos else 0.5))

    def p(g):
        value = 1 / alphabet
        for k, (count, discount) in enumerate(levels, 1):
            own, same = g[len(g) - k :], [c for x, c in count.items() if x[:-1] == g[len(g) - k : -1]]
            if same:
                value = max(count.get(own, 0) - discount, 0) / sum(same) + discount * len(same) / sum(same) * value
        return value

    def log2(word):
        padded = chr(language_id.START) * (order - 1) + word + chr(language_id.END)
        return sum(np.log2(p(padded[k - order + 1 : k + 1])) for k in range(order - 1, len(padded)))

    return log2, p, alphabet


def test_kneser_ney_against_dictionaries():
    counts = {"abab": 3, "abba": 1, "baab": 2, "cab": 1, "a": 5}
    m = language_id.KneserNey.fit(list(counts), np.array(list(counts.values())), language_id.ORDER)
    m = language_id.KneserNey.unpacked(**m.packed())
    log2, p, alphabet = kneser_ney_by_dictionaries(counts, language_id.ORDER)
    found = language_id.Identifier(["x"], [m])
    for text in ("abab", "cab abba", "zz a", "bbbb abcabc"):
        bits, chars = found.cross_entropies([text, None, text])
        assert chars.tolist() == [sum(len(w) + 1 for w in text.split()), 0, chars[0]]
        assert bits[0, 0] == pytest.approx(-sum(map(log2, text.split())) / chars[0]) and bits[2, 0] == pytest.approx(bits[0, 0])
    # over the alphabet and one unknown character the probabilities sum to one
    for history in ((1, 1, 1, 1), (1, 97, 98, 97), (98, 97, 97, 98)):
        codes = [ord("a"), ord("b"), ord("c"), language_id.END, ord("z")]
        assert len(codes) == alphabet
        assert (2 ** m.log2(np.array([[*history, c] for c in codes], np.uint32))).sum() == pytest.approx(1, abs=1e-9)


def test_language_id_of_long_words_and_blocks(monkeypatch):
    m = language_id.KneserNey.fit(["abab", "abba"], np.array([3, 1]))
    texts = ["ab" * 3000, "abab abba " * 50, "a b c d " * 20]
    want = language_id.Identifier(["x", "y"], [m, m]).cross_entropies(texts)
    monkeypatch.setattr(language_id, "BLOCK_CHARS", 7)
    monkeypatch.setattr(language_id, "SLICE_BYTES", 10)
    got = language_id.Identifier(["x", "y"], [m, m]).cross_entropies(texts)
    assert np.allclose(got[0], want[0]) and (got[1] == want[1]).all()


def test_columns_of_the_callers_stay(spark):
    """Tables that already have columns of the names that models add."""
    rows = [(i, ("you vermolt thing " if i % 5 == 0 else "") + "the water under the bridge", "en", 7.5, "mine", -1, True) for i in range(300)]
    d = spark.createDataFrame(rows, "doc_id long, text string, lang string, score double, lang_pred string, predicted int, accepted boolean")
    labels = spark.createDataFrame([(i, int(i % 5 == 0)) for i in range(300)], "doc_id long, toxic int")
    kept = toxicity.clean(d, labels)
    assert kept.columns == d.columns and sorted(map(tuple, kept.collect())) == [r for r in rows if r[0] % 5]
    kept = language_id.accepted(d)
    assert kept.columns == d.columns and sorted(map(tuple, kept.collect())) == rows


def test_samples_stay_bounded_when_rows_repeat(spark):
    labels = spark.createDataFrame([(i, int(i % 2)) for i in (0, 1, 3, 4)], "doc_id long, toxic int")
    many = spark.range(30_000).select(F.lit(0).cast("long").alias("doc_id"), F.concat(F.lit("t"), F.col("id")).alias("text"), F.lit("en").alias("lang"))
    assert common.held_out is not None and toxicity.training_rows(many, labels, 500).count() < 700
    assert toxicity.training_rows(many, labels, 10**6, 10_000).count() < 2600
    same = many.withColumn("text", F.lit("one text"))
    assert toxicity.training_rows(same, labels).count() == 1
    assert language_id.sample(many.withColumn("doc_id", F.lit(None).cast("long")), 300).count() < 450
    assert language_id.sample(many, 10**6, 6_000).count() < 1500


def test_label_model_estimates_the_label_voter():
    """Labels that agree with the other voters less often get a lower accuracy."""
    r = np.random.default_rng(3)
    truth = r.random(4000) < 0.3
    fired = [frozenset(k for k in range(6) if r.random() < (0.7 if t else 0.05)) for t in truth]
    polarity = np.ones(6)
    found = []
    for wrong in (0.02, 0.25):
        labels = np.where(r.random(4000) < wrong, ~truth, truth).astype(int)
        m = toxicity.LabelModel.fit(toxicity.Votes(fired, [1] * 4000, 6), polarity, labels)
        assert m.label_fire[0] == pytest.approx(wrong, abs=0.05) and m.label_fire[1] == pytest.approx(1 - wrong, abs=0.05)
        assert ((m.posterior(toxicity.Votes(fired, [1] * 4000, 6)) > 0.5) == truth).mean() > 0.97
        found.append(m.prior)
    assert found == pytest.approx([0.3, 0.3], abs=0.05)


def test_votes_against_a_dense_matrix():
    r = np.random.default_rng(1)
    dense, amount, w = (r.random((50, 7)) < 0.3) * 1.0, r.integers(1, 5, 50), r.random(50)
    v = toxicity.Votes([frozenset(np.flatnonzero(x).tolist()) for x in dense], amount.tolist(), 7)
    assert np.allclose(v.per_voter(w), (w * amount) @ dense) and np.allclose(v.per_kind(np.arange(7.0)), dense @ np.arange(7.0))
    assert np.allclose(v.together(w, 16), dense.T @ (dense * (w * amount)[:, None]), atol=1e-4)


def test_source_mix(spark, docs, nothing):
    rows = [(i, prose(rng.randint(1, 60)), f"s{i % 4}" if i % 9 else None) for i in range(3000)]
    d = spark.createDataFrame(rows, "doc_id long, text string, source string").repartition(5)
    done = source_mix.mix(d, block_docs=128)
    got = done.collect()
    by = {}
    for r in got:
        by[r.target, r.source_size] = by.get((r.target, r.source_size), 0) + r["copies"] * r.size
        assert 0 <= r["copies"] <= 3
    assert len(got) == 3000 and all(abs(taken - t) <= max(0.02 * t, 60) and t <= 3 * size + 1e-6 for (t, size), taken in by.items())
    assert sum(t for t, _ in by) == pytest.approx(sum(len(t.split()) for _, t, _ in rows))
    assert sorted(map(tuple, source_mix.mix(d.repartition(2), block_docs=128).collect())) == sorted(map(tuple, got))
    mixed = source_mix.apply(d, done)
    assert mixed.columns == d.columns and mixed.count() == sum(r["copies"] for r in got)
    awkward = source_mix.mix(docs)
    assert awkward.count() == len(ROWS) and source_mix.apply(docs, awkward).count() == awkward.agg(F.sum("copies")).first()[0]
    assert source_mix.mix(nothing).count() == 0


def brute_sets():
    out = []
    for i, t, *_ in ROWS:
        w = (t or "").encode().translate(bytes(ngram_join.LOWER)).split()
        out.append((i, {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} if w else set()))
    return out


def components_of(sets):
    root = list(range(len(sets)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in range(len(sets)):
        for b in range(a):
            x, y = sets[a][1], sets[b][1]
            if x and y and 100 * len(x & y) >= 75 * len(x | y):
                root[find(a)] = find(b)
    return [find(k) for k in range(len(sets))]


def test_ngram_join(docs, nothing):
    sets = [x for x in brute_sets() if x[0] is not None]
    roots = components_of(sets)
    least = {}
    for (i, _), r in zip(sets, roots, strict=True):
        least[r] = min(i, least.get(r, i))
    want = sorted((i, len(s), least[r]) for (i, s), r in zip(sets, roots, strict=True))
    got = sorted((r.doc_id, r.n_shingles, r.component_id) for r in ngram_join.join(docs.where("doc_id is not null")).collect())
    assert got == want
    kept = ngram_join.deduplicate(docs.where("doc_id is not null"))
    assert kept.columns == docs.columns and kept.count() == len(set(roots))
    assert ngram_join.join(nothing).count() == 0


def test_ngram_join_near_the_threshold(spark):
    """Random edits of short and long texts, of which many stand close to the limit."""
    r = random.Random(11)
    rows = []
    for n in (5, 6, 7, 8, 9, 11, 14, 20, 40, 90, 200):
        base = [f"w{r.randint(0, 10**6)}" for _ in range(n)]
        for _ in range(8):
            w = list(base)
            for _ in range(r.randint(0, max(1, n // 30))):
                w[r.randrange(len(w))] = f"e{r.randint(0, 10**6)}"
            rows.append((len(rows), " ".join(w[: len(w) - r.randint(0, 1)])))
    sets = [(i, {tuple(t.split()[k : k + 5]) for k in range(max(1, len(t.split()) - 4))}) for i, t in rows]
    roots = components_of(sets)
    least = {}
    for (i, _), c in zip(sets, roots, strict=True):
        least[c] = min(i, least.get(c, i))
    got = {x.doc_id: x.component_id for x in ngram_join.join(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {i: least[c] for (i, _), c in zip(sets, roots, strict=True)}


def test_scarce_sets_meet_shingle_by_shingle():
    h = np.sort(np.random.default_rng(5).integers(0, 2**63, 60).astype(np.uint64))
    index, units = ngram_join.subsets(h, np.array([60]), np.array([9], np.uint64))
    for k in ngram_join.bands_of(60):
        assert (units[3][units[1] == k] >= ngram_join.need(np.array([60]), k)).all() or 0 in units[1]


def test_chat_format(spark):
    said = r"\### Assistant: </turn> ok"
    rows = [(1, 0, "user", said), (1, 1, "assistant", said), (1, 2, "assistant", None), (2, 1, "assistant", "b\n"), (2, 0, "system: x", "a\\"), (None, 0, None, "<|image:0|>"), (3, None, "user", "")]
    t = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").repartition(3)
    out = chat_format.format_turns(t)
    assert all(x.formatted.count("###") == 1 and x.formatted.count("</turn>") == 1 for x in out.collect())
    got = {r.conv_id: r for r in chat_format.read_digests(out).collect()}
    by = {}
    for c, n, role, text in sorted(rows, key=lambda r: (r[0] or 0, -1 if r[1] is None else r[1])):
        by.setdefault(c, []).append((role or "", text or ""))
    for c, turns in by.items():
        assert got[c].n_turns == len(turns)
        assert got[c].turns_sha256 == hashlib.sha256("".join(f"{a}\n{b}\n" for a, b in turns).encode()).hexdigest()
        told = "".join(b for a, b in turns if a == "assistant")
        assert (got[c].loss_chars, got[c].loss_sha256) == (len(told), hashlib.sha256(told.encode()).hexdigest())


def test_chat_parts():
    parts = chat_format.parse_parts('[{"type": "text", "text": "see <|image:0|>"}, {"type": "image", "ref": "a.png", "width": 56, "height": 28}, {"type": "document", "ref": "d", "pages": [[{"type": "audio", "ref": "s", "seconds": 2}]]}]', True)
    text, spans, attached, tokens = chat_format.format_turn("assistant", parts)
    assert [a["ref"] for a in attached] == ["a.png", "d", "s"] and tokens == 2 + 2 + 50
    assert all(text[a["at"] :].startswith(f"<|{a['kind']}:{k}|>") for k, a in enumerate(attached))
    assert [chat_format.unescape(text[a:b]) for a, b in spans] == ["see <|image:0|>"]


def test_spot_signatures(spark, docs, nothing):
    prints = spot_signatures.fingerprints(docs).collect()
    by = {}
    for r in prints:
        by.setdefault(r.doc_id, set()).add(r.fingerprint)
    assert len(prints) == len(ROWS) and by[0] == by[1] and by[3] == by[4]
    rows = docs.where("doc_id is not null").dropDuplicates(["doc_id"]).select("doc_id", F.coalesce("text", F.lit("")).alias("text")).withColumn("tie", F.xxhash64("text"))
    nxt = {r.doc_id: r.next_text for r in spot_signatures.with_next(rows, ["text"], "tie").collect()}
    order = sorted({r[0]: r[1] or "" for r in ROWS if r[0] is not None}.items(), reverse=True)
    assert nxt == {i: order[(k + 1) % len(order)][1] for k, (i, _) in enumerate(order)}
    texts = [(i, " ".join(("the", "of", "and")[k % 3] + f" w{k + (i if k % 40 < i else 0)} v{k}" for k in range(80))) for i in range(8)]
    some = spot_signatures.fingerprints(spark.createDataFrame(texts, "doc_id long, text string"))
    sets = {r.doc_id: set(r.signatures) for r in some.collect()}
    want = {(a, b) for a in sets for b in sets if a < b and len(sets[a] & sets[b]) >= 0.75 * len(sets[a] | sets[b])}
    assert {(r.a, r.b) for r in spot_signatures.near_pairs(some, 0.75).collect()} == want and 0 < len(want) < 28
    assert spot_signatures.fingerprints(nothing).count() == 0


def test_spot_query_against_brute_force(spark, tmp_path):
    """Edited texts, digests and likenesses of the registered query, in plain Python."""
    rows = [(i, t) for i, t, *_ in ROWS[:-2]]
    spark.createDataFrame(rows, "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    got = {r.doc_id: r for r in spot_signatures.query(spark, f"file://{tmp_path}").collect()}
    order = sorted(rows, key=lambda r: -r[0])
    texts = {i: t or "" for i, t in rows}
    after = {i: order[(k + 1) % len(order)][0] for k, (i, _) in enumerate(order)}
    edited = {}
    for i, t in texts.items():
        cut = len(t) // 3
        edited[i] = t[: len(t) - cut] + texts[after[i]][:cut]
    prints = spark.createDataFrame([(2 * i, t) for i, t in texts.items()] + [(2 * i + 1, t) for i, t in edited.items()], "doc_id long, text string")
    sets = {r.doc_id: (set(r.signatures), r.fingerprint) for r in spot_signatures.fingerprints(prints).collect()}

    def alike(a, b):
        j = len(a & b) / len(a | b)
        return j if j >= spot_signatures.LEAST else 0.0

    assert set(got) == set(texts)
    for i, r in got.items():
        own, new, nxt = sets[2 * i], sets[2 * i + 1], sets[2 * after[i]]
        assert (r.n_chars, r.edited_sha256) == (len(texts[i]), hashlib.sha256(edited[i].encode()).hexdigest())
        assert (r.fingerprint, r.edited_fingerprint, r.n_signatures) == (own[1], new[1], len(own[0]))
        assert (r.near_edited, r.near_next) == pytest.approx((alike(own[0], new[0]), alike(own[0], nxt[0])))


def test_spot_signatures_of_kept_passages_stay(spark):
    """An edit that moves the density of anchors leaves the signatures of what it does not touch."""
    bare = [f"k{i}x v{i}y" for i in range(60)]
    rich = " ".join(f"the w{i} of u{i}" for i in range(60))
    rows = [(0, " ".join(bare)), (1, " ".join(bare[:40]) + " " + rich), (2, rich), (3, rich + " " + " ".join(bare)), (4, "k0x v0y k1x v1y"), (5, "k0x v0y k1x the w1 of"), (6, " ".join(bare[:20]) + " the " + " ".join(bare[20:40]) + " and " + rich)]
    s = {r.doc_id: set(r.signatures) for r in spot_signatures.fingerprints(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert len(s[0] & s[1]) >= 0.6 * len(s[0]) and len(s[2] & s[3]) >= 0.9 * len(s[2]) and len(s[0] & s[3]) >= 0.9 * len(s[0])
    assert s[4] & s[5] and len(s[0] & s[6]) >= 0.6 * len(s[0])


def test_with_next_over_many_buckets(spark):
    ids = rng.sample(range(-10**6, 10**6), 500)
    df = spark.createDataFrame([(i, f"t{i}") for i in ids], "doc_id long, text string").withColumn("tie", F.lit(0))
    got = {r.doc_id: r.next_text for r in spot_signatures.with_next(df, ["text"], "tie").collect()}
    order = sorted(ids, reverse=True)
    assert got == {i: f"t{order[(k + 1) % len(order)]}" for k, i in enumerate(order)}


def test_word_hashes_stand_apart():
    words, many = ngram_join.word_hashes(pa.array(["ab AB\tab", None, "", " x  y "]))
    assert many.tolist() == [3, 0, 0, 2] and len(set(words[:3].tolist())) == 1 and words[3] != words[4]

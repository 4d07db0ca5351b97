"""The pipeline's stages, one after the other, against plain Python on a small awkward table."""

import hashlib
import random
from collections import Counter

import numpy as np
import pytest

import corpus_pipeline
from skewgraph import _tokenizer_assets
from skewgraph.llm import byte_bpe, common, language_id, source_mix, toxicity

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, score double, accepted string, row string"
EN, DE = "the water under bridge and then they went home over hills".split(), "das wasser unter der brücke und dann gingen sie nach hause".split()


@pytest.fixture(scope="module")
def given(spark, tmp_path_factory):
    r, rows, labels = random.Random(5), [], []
    for i in range(260):
        words = [r.choice(DE if i % 3 == 0 else EN) for _ in range(r.randint(20, 50))]
        toxic = i % 7 == 0
        if toxic:
            words[5:5] = ["vermolt", "vermoltish"]
        rows.append((i, " ".join(words), "de" if i % 3 == 0 else "en", f"s{i % 4}" if i % 11 else None, i, 0.5, "kept", f"r{i}"))
        labels.append((i, 1, int(toxic)))
    base = " ".join(r.choice(EN) for _ in range(120))
    near = " ".join("bridge" if k == 60 else w for k, w in enumerate(base.split()))
    rows += [(900 + k, t, "en", "s1", 1, 1.5, None, "copy") for k, t in enumerate([base, near, base, base + " home"])]
    rows += [(950, None, None, None, None, None, None, None), (951, "", "en", "s2", 0, 0.0, "", ""), (952, "123 !!", None, "s2", 0, 0.0, "", ""), (None, "they went home over the hills and then under the bridge", "en", "s0", 0, 0.0, "", "")]
    rows += [rows[1], (901, "they went home over the hills and under the water then home over the bridge", "en", "s1", 1, 1.5, None, "copy")]
    path = tmp_path_factory.mktemp("corpus")
    spark.createDataFrame(rows, SCHEMA).repartition(3).write.parquet(f"{path}/documents.parquet")
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{path}/labels.parquet")
    return f"file://{path}", rows


def bag(rows):
    return Counter(tuple(r) for r in rows)


def sets_of(text):
    w = (text or "").split()
    return {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} if w else set()


def test_stages_against_brute_force(spark, given):
    path, rows = given
    docs = common.table(spark, path, "documents")
    assert [n for n, _ in corpus_pipeline.STAGES] == ["toxicity", "language_id", "ngram_join", "source_mix", "byte_bpe"]
    stages = dict(corpus_pipeline.STAGES)

    # toxicity: the model's linear score, features found word by word
    model = toxicity.fit(docs, common.table(spark, path, "labels"))
    n = len(model.terms)

    def toxic(text):
        words = set(toxicity.WORD.findall((text or "").lower()))
        hits = {w for w in words if w in toxicity.INSULTS or any(t in model.index for t in toxicity.terms_of(w))}
        fired = {model.index[t] for w in words for t in toxicity.terms_of(w) if t in model.index} | ({n} if words & toxicity.INSULTS else set())
        fired |= {n + 1 + k for k, p in enumerate(toxicity.PATTERNS.values()) if p.search(text or "")}
        fired |= {n + 4 + k for k, least in enumerate(toxicity.HITS) if len(hits) >= least} | (set() if hits else {n + 4 + len(toxicity.HITS)})
        return 1 / (1 + np.exp(-(model.bias + sum(model.weights[i] for i in fired)))) >= toxicity.THRESHOLD

    clean = stages["toxicity"](spark, docs, path)
    want = [r for r in rows if not toxic(r[1])]
    assert clean.columns == docs.columns and bag(clean.collect()) == bag(want)
    assert {r[0] for r in rows} - {r[0] for r in want} == {i for i in range(260) if i % 7 == 0}

    # language: texts with letters of both known languages stay
    spoken = stages["language_id"](spark, clean, path)
    want = [r for r in want if any(c.isalpha() for c in r[1] or "")]
    assert spoken.columns == docs.columns and bag(spoken.collect()) == bag(want)
    marks = language_id.identify(clean.select("doc_id", "text"), language_id.fit(language_id.training_rows(clean))).collect()
    assert all(m.lang_pred == ("de" if m.doc_id % 3 == 0 else "en") for m in marks if m.doc_id is not None and m.doc_id < 260)

    # near duplicates: of each component of all pairs the least id, null last, then one of equal rows
    distinct = [sets_of(r[1]) for r in want]
    root = list(range(len(want)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in range(len(want)):
        for b in range(a):
            both = len(distinct[a] & distinct[b])
            if both and 100 * both >= 75 * len(distinct[a] | distinct[b]):
                root[find(a)] = find(b)
    groups = {}
    for k, r in enumerate(want):
        groups.setdefault(find(k), []).append(r)
    single = stages["ngram_join"](spark, spoken, path)
    got = single.collect()
    assert single.columns == docs.columns and len(got) == len(groups)
    left = bag(got)
    for members in groups.values():
        least = min(members, key=lambda r: (r[0] is None, r[0] or 0))[0]
        assert sum(left[r] for r in set(members) if r[0] == least) == 1

    # mixing: every row as often as decided, near the targets, and again the same
    decided = source_mix.mix(single).collect()
    mixed = stages["source_mix"](spark, single, path)
    times = {(d.doc_id, d.size): d.copies for d in decided}
    assert bag(mixed.collect()) == Counter({tuple(r): times[r.doc_id, len((r.text or "").split())] for r in got if times[r.doc_id, len((r.text or "").split())]})
    total = sum(len((r.text or "").split()) for r in got)
    assert sum(len((r.text or "").split()) for r in mixed.collect()) == pytest.approx(total, rel=0.1)

    # encoding: the library's ids and the texts again
    import tiktoken

    lib = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=byte_bpe.read_ranks(_tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")), special_tokens={})
    sha = lambda data: hashlib.sha256(data).hexdigest()
    coded = [lib.encode_ordinary(r.text or "") for r in mixed.collect()]
    want = Counter((r.doc_id, len(ids), sha(np.array(ids, "<u4").tobytes()), sha((r.text or "").encode())) for r, ids in zip(mixed.collect(), coded, strict=True))
    assert bag(stages["byte_bpe"](spark, mixed, path).collect()) == want
    assert bag(corpus_pipeline.run(spark, path).collect()) == want


def test_empty_tables(spark, given, tmp_path):
    path, _ = given
    common.table(spark, path, "documents").limit(0).write.parquet(f"{tmp_path}/documents.parquet")
    common.table(spark, path, "labels").limit(0).write.parquet(f"{tmp_path}/labels.parquet")
    assert corpus_pipeline.run(spark, f"file://{tmp_path}").count() == 0

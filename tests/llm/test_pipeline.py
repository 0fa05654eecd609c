"""The pipeline against a plain-Python version of all its stages."""

import glob

import corpus_pipeline
from conftest import DATA
from test_operators import brute_copies, brute_pairs, brute_scores

from pairlens.llm import bpe, decontam, langid, ngram_join, token_store
from pairlens.llm import vectext as V


def brute_clean(text, grams, n):
    words = V.python_words(text)
    gone = set()
    for i in range(len(words) - n + 1):
        if tuple(words[i : i + n]) in grams:
            gone |= set(range(i, i + n))
    if not gone:
        return text
    if len(gone) > decontam.COVERAGE * len(words):
        return None
    out, at, k = "", 0, 0
    low = text.lower()
    spans = []
    for w in words:
        s = low.index(w, at)
        spans.append((s, s + len(w)))
        at = s + len(w)
    k, last = 0, 0
    while k < len(words):
        if k in gone:
            j = k
            while j + 1 in gone:
                j += 1
            out += text[last : spans[k][0]]
            last, k = spans[j][1], j
        k += 1
    return out + text[last:]


def test_pipeline_against_brute_force(spark, tmp_path, monkeypatch):
    sf = f"{DATA}/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    model = langid.train(docs)
    rows = sorted(tuple(r) for r in docs.select("doc_id", "text", "source").collect())
    kept = []
    for i, t, s in rows:
        scores, n = brute_scores(model, t)
        if n and len(set(scores)) > 1:
            kept.append((i, t, s))
    parent = {i: i for i, _, _ in kept}

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for a, b, _, _ in brute_pairs([(i, t) for i, t, _ in kept], ngram_join.N, ngram_join.THRESHOLD):
        x, y = sorted((root(a), root(b)))
        parent[y] = x
    kept = [r for r in kept if root(r[0]) == r[0]]
    items = [V.python_words(r.text) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    n = decontam.MATCH_WORDS
    grams = {tuple(w[k : k + n]) for w in items for k in range(len(w) - n + 1)}
    kept = [(i, c, s) for i, t, s in kept if (c := brute_clean(t, grams, n)) is not None]
    b = bpe.Bpe.load(bpe.TOKENIZER)
    ids = {i: b.encoding.encode_ordinary(t) for i, t, _ in kept}
    want = [(i, ids[i]) for i, _, n in brute_copies(kept, lambda t: len(b.encoding.encode_ordinary(t))) for _ in range(n)]

    monkeypatch.setattr(token_store, "shared_dir", lambda _: f"file://{tmp_path}/x")
    got = corpus_pipeline.run(spark, sf).collect()
    (path,) = glob.glob(f"{tmp_path}/x/dict/*.zdict")
    dictionary = open(path, "rb").read()
    assert {r.dict_hash for r in got} == {token_store.dictionary_hash(dictionary)}
    assert sorted((r.doc_id, token_store.decode(bytes(r.payload), dictionary, r.id_bytes)) for r in got) == sorted(want)


def test_pipeline_on_odd_and_empty_tables(spark, tmp_path):
    words = [f"w{k}" for k in range(300)]
    rows = [(1, " ".join(words), "en", "a", 9), (1, " ".join(words), "en", "a", 9), (2, None, "en", None, None), (None, "hello there", None, "a", 3), (3, "", "de", "b", 0), (4, "   ", None, None, None), (5, "hallo du da", "de", "b", 11), (6, "word " * 50_000, "en", "a", 5)]
    schema = "doc_id BIGINT, text STRING, lang STRING, source STRING, n_chars BIGINT"
    for name, data in (("odd", rows), ("empty", [])):
        spark.createDataFrame(data, schema).write.parquet(f"file://{tmp_path}/{name}/documents.parquet")
        spark.createDataFrame([(1, None), (2, "some item text")], "item_id BIGINT, text STRING").write.parquet(f"file://{tmp_path}/{name}/benchmark.parquet")
        got = corpus_pipeline.run(spark, f"file://{tmp_path}/{name}").collect()
        assert {r.doc_id for r in got} <= {1, 5, 6, None} and bool(got) == bool(data)


def test_stages_keep_the_columns(spark):
    sf = f"{DATA}/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    assert 4 <= len(corpus_pipeline.STAGES) <= 5
    for _, stage in corpus_pipeline.STAGES[:-1]:
        assert stage(spark, docs, sf).columns == docs.columns

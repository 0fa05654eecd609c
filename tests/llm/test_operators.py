"""The ten operators against brute force, exact round trips and odd inputs."""

import hashlib
import itertools
import random

import numpy as np
import pytest
from conftest import DATA, rows_of
from pyspark.sql import functions as F

from pairlens.llm import bpe, decontam, exact_dedup, langid, license_scan, mixing, ngram_join, queries, resharding, token_counts, token_store, warc_store
from pairlens.llm import vectext as V

SCHEMA = "doc_id BIGINT, text STRING, lang STRING, source STRING, n_chars BIGINT, id BIGINT, size INT, digest STRING, copy STRING, __gone INT, row STRING, comp BIGINT, pred_lang STRING"
WORDS = [f"w{i}" for i in range(400)]


def sentence(rng, n):
    return " ".join(rng.choice(WORDS) for _ in range(n))


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls in every column, empty and very long texts, repeated rows and ids, ties, clashing column names."""
    rng = random.Random(3)
    base, item = sentence(rng, 60), sentence(rng, 30)
    long = sentence(rng, 60_000)
    texts = [None, "", " \n ", "one", "one", base, base, base + " and a tail", base.upper() + "!", long, long + " end", item, sentence(rng, 50) + " " + item + ", " + sentence(rng, 50), "Ünïcode ß × 日本語 x's", "Released under the MIT License.", "*** $$$"]
    rows = [(i, t, None if i % 3 == 0 else ("en", "de")[i % 2], None if i % 5 == 0 else f"s{i % 2}", None if t is None else len(t), 1, 2, "d", "c", 0, "r", 9, "p") for i, t in enumerate(texts)]
    rows += [rows[5], rows[5], (None, base, "en", "s0", 3, *[None] * 8), (None, None, None, None, None, *[None] * 8), (7, "another text for an id that repeats", "en", "s1", 4, *[None] * 8)]
    df = spark.createDataFrame(rows, SCHEMA)
    bench = spark.createDataFrame([(0, item), (1, None), (2, ""), (3, "too short")], "item_id BIGINT, text STRING")
    return df, bench, item


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


# ---- text kernels


def test_words_and_hashes_match_python():
    rng = random.Random(1)
    alphabet = "aB3é ÄßÇ\n.,'×日Ω "
    texts = ["".join(rng.choice(alphabet) for _ in range(rng.randint(0, 40))) for _ in range(500)] + [None, ""]
    import pyarrow as pa

    seen = {}
    for a, b, raw, offsets in V.chunks(pa.array(texts), 200):
        folded = V.fold(raw)
        starts, ends, first = V.words(folded, offsets)
        h = V.span_hashes(folded, starts, ends)
        for d in range(b - a):
            want = V.python_words(texts[a + d])
            got = [folded[x:y].tobytes().decode() for x, y in zip(starts[first[d] : first[d + 1]], ends[first[d] : first[d + 1]])]
            assert got == want
            for w, x in zip(want, h[first[d] : first[d + 1]].tolist()):
                assert seen.setdefault(w, x) == x
    assert len(set(seen.values())) == len(seen)


# ---- 1


def brute_pairs(rows, n, threshold):
    sets = {}
    for i, t in rows:
        w = V.python_words(t)
        if i is not None and w:
            sets.setdefault(i, []).append(frozenset([" ".join(w)] if len(w) < n else [" ".join(w[k : k + n]) for k in range(len(w) - n + 1)]))
    out = set()
    reps = {}
    for i in sorted(sets):
        for s in sets[i]:
            if s in reps and reps[s] != i:
                out.add((reps[s], i, len(s), len(s)))
            reps.setdefault(s, i)
    for (s, i), (r, j) in itertools.combinations(reps.items(), 2):
        o = len(s & r)
        if i != j and o and o >= threshold * len(s | r) - 1e-9:
            out.add((min(i, j), max(i, j), o, len(s | r)))
    return out


def test_t_occurrence_is_exact():
    rng = np.random.default_rng(5)
    for trial in range(30):
        base = rng.choice(5000, 120, replace=False)
        sets = []
        for _ in range(40):
            s = base.copy()
            swap = rng.random(120) < rng.choice([0.02, 0.1, 0.3])
            s[swap] = rng.integers(5000, 9000, swap.sum())
            sets.append(np.unique(s[: rng.integers(60, 121)]).astype(np.uint64))
        t = rng.choice([0.5, 0.6, 0.8])
        got = {(min(i, j), max(i, j), o) for i, j, o in ngram_join.t_occurrence(sets, t)}
        want = set()
        for i, j in itertools.combinations(range(40), 2):
            o = len(np.intersect1d(sets[i], sets[j]))
            if o >= t * (len(sets[i]) + len(sets[j]) - o) - 1e-9:
                want.add((i, j, o))
        assert got == want


def test_jaccard_on_odd_rows(odd):
    df = odd[0]
    want = brute_pairs([(r.doc_id, r.text) for r in df.collect()], ngram_join.N, ngram_join.THRESHOLD)
    got = {tuple(r) for r in ngram_join.jaccard_pairs(df).collect()}
    assert {x for x in want if x[0] != x[1]} == got


def test_jaccard_tiles_cover_a_large_block(spark, monkeypatch):
    rng = random.Random(8)
    base = sentence(rng, 100).split()
    rows = []
    for i in range(60):
        w = list(base)
        w[rng.randrange(100)] = f"x{i}"
        rows.append((i, " ".join(w)))
    df = spark.createDataFrame(rows, "doc_id BIGINT, text STRING")
    want = brute_pairs(rows, 3, 0.6)
    monkeypatch.setattr(ngram_join, "TILE", 17)
    assert {tuple(r) for r in ngram_join.jaccard_pairs(df).collect()} == want
    assert ngram_join.drop_near_duplicates(df).count() == 1


def brute_all_pairs(rows, n, threshold):
    sets = set()
    for i, t in rows:
        w = V.python_words(t)
        if i is not None and w:
            sets.add((i, frozenset([" ".join(w)] if len(w) < n else [" ".join(w[k : k + n]) for k in range(len(w) - n + 1)])))
    return {(min(i, j), max(i, j), len(s & r), len(s | r)) for (i, s), (j, r) in itertools.combinations(sets, 2) if i != j and len(s & r) >= threshold * len(s | r) - 1e-9}


@pytest.mark.parametrize("tile", [ngram_join.TILE, 2])
def test_all_pairs_has_every_pair_of_copies_and_near_copies(spark, odd, monkeypatch, tile):
    rng = random.Random(12)
    base = sentence(rng, 80)
    near, far = base.rsplit(" ", 6)[0] + " and an end", sentence(rng, 40)
    rows = [(i, (base, near, far, base + " x")[0 if i < 50 else 1 if i < 80 else 2 if i < 100 else 3]) for i in range(101)]
    rows += [(3, near), (3, base), (90, base)]
    monkeypatch.setattr(ngram_join, "CHUNK", 7)
    monkeypatch.setattr(ngram_join, "TILE", tile)
    for df in (spark.createDataFrame(rows, "doc_id BIGINT, text STRING"), odd[0]):
        want = brute_all_pairs([(r.doc_id, r.text) for r in df.collect()], ngram_join.N, ngram_join.THRESHOLD)
        got = [tuple(r) for r in ngram_join.all_pairs(df).collect()]
        assert len(got) == len(set(got)) and set(got) == want


def brute_classes(rows, n, threshold):
    pairs = brute_all_pairs(rows, n, threshold)
    least = {i: i for i, _ in rows if i is not None}
    links = dict.fromkeys(least, 0)
    for a, b, _, _ in pairs:
        links[a] += 1
        links[b] += 1
    for _ in least:
        for a, b, _, _ in pairs:
            least[a] = least[b] = min(least[a], least[b])
    return {(i, least[i], links[i]) for i in least}


@pytest.mark.parametrize("tile", [ngram_join.TILE, 3])
def test_classes_have_a_row_a_document_and_all_links(spark, odd, monkeypatch, tile):
    monkeypatch.setattr(ngram_join, "TILE", tile)
    rng = random.Random(24)
    base = sentence(rng, 80)
    near, far = base.rsplit(" ", 6)[0] + " and an end", sentence(rng, 40)
    rows = [(i, (base, near, far, base + " x")[0 if i < 15 else 1 if i < 25 else 2 if i < 30 else 3]) for i in range(32)]
    rows += [(3, far), (3, ""), (9, base), (40, None), (41, "..."), (42, "alone by itself"), (None, base)]
    for df in (spark.createDataFrame(rows, "doc_id BIGINT, text STRING"), odd[0]):
        made = ngram_join.classes(df)
        assert made.columns == ["doc_id", "class_id", "links"]
        got = [tuple(r) for r in made.collect()]
        want = brute_classes([(r.doc_id, r.text) for r in df.collect()], ngram_join.N, ngram_join.THRESHOLD)
        assert len(got) == len(want) and set(got) == want


def near_copies(rng, n, words=100):
    base = sentence(rng, words).split()
    rows = []
    for i in range(n):
        w = list(base)
        w[rng.randrange(words)] = f"x{i}"
        rows.append((i, " ".join(w)))
    return rows


@pytest.mark.parametrize("across", [False, True])
def test_long_posting_lists_by_matrix_or_by_merging_give_the_same(monkeypatch, across):
    rng = np.random.default_rng(23)
    bases = [rng.choice(3000, k, replace=False) for k in (90, 40, 30)]
    sets = []
    for i in range(400):
        s = bases[i % 3].copy()
        swap = rng.random(s.size) < rng.choice([0.02, 0.2, 0.4])
        s[swap] = rng.integers(3000, 5000, swap.sum())
        sets.append(np.unique(s[: rng.integers(20, s.size + 1)]).astype(np.uint64))
    side = rng.integers(0, 2, 400) if across else None
    got = {}
    for least in (1, 10**9):
        monkeypatch.setattr(ngram_join, "DENSE", least)
        got[least] = sorted(ngram_join.t_occurrence(sets, 0.43, side))
    assert got[1] == got[10**9] and len(got[1]) > 1000


@pytest.mark.parametrize("search", ["_search", "_links"])
def test_memory_of_a_block_does_not_grow_with_its_pairs(monkeypatch, search):
    import tracemalloc

    import pyarrow as pa

    m = 1200
    monkeypatch.setattr(ngram_join, "FLUSH", 1 << 12)
    sets = []
    for a, b, raw, offsets in V.chunks(pa.array([t for _, t in near_copies(random.Random(21), m)])):
        g, first = ngram_join.gram_sets(raw, offsets, ngram_join.N)
        sets += [g[first[i] : first[i + 1]].tobytes() for i in range(b - a)]
    batch = pa.RecordBatch.from_pydict({"block": pa.array([1] * m), "id": pa.array(range(m)), "grams": pa.array(sets, pa.binary()), "weight": pa.array([1] * m), "side": pa.array([0] * m), "cross": pa.array([False] * m)})
    tracemalloc.start()
    rows = 0
    for out in getattr(ngram_join, search)(ngram_join.THRESHOLD)(iter([batch])):
        rows += out.num_rows
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert rows == {"_search": m * (m - 1) // 2, "_links": m}[search] and peak < 40e6


@pytest.mark.parametrize("grams", [ngram_join.TILE_GRAMS, 700])
def test_large_groups_are_cut_by_grams_and_keep_one_document(spark, odd, monkeypatch, grams):
    monkeypatch.setattr(ngram_join, "TILE_GRAMS", grams)
    rng = random.Random(22)
    rows = near_copies(rng, 40) + [(100 + i, t) for i, t in near_copies(rng, 30, 60)] + [(5, "some other text of this id"), (200, "some other text of this id"), (201, None), (202, "")]
    df = spark.createDataFrame(rows, "doc_id BIGINT, text STRING")
    assert sorted(r.doc_id for r in ngram_join.drop_near_duplicates(df).collect()) == [0, 100, 201, 202]
    assert {tuple(r) for r in ngram_join.jaccard_pairs(df).collect()} == brute_pairs(rows, ngram_join.N, ngram_join.THRESHOLD)
    cells = spark.createDataFrame([(1, i, b"x" * 8) for i in range(40)], "comp BIGINT, id BIGINT, grams BINARY")
    made = ngram_join._cells(cells, spark.createDataFrame([(1, 98)] * 40, "comp BIGINT, size BIGINT"))
    assert made.select("block").distinct().count() == (1 if grams > 4000 else 21)


def test_copies_with_words_changed_cut_or_inserted_pair(spark):
    ids = [81, 584, 636, 1093, 1438, 2643, 2723, 4774, 6487, 6970, 9154]
    df = spark.read.parquet(f"{DATA}/sf0.1/documents.parquet").filter(F.col("doc_id").isin(ids))
    got = {tuple(r) for r in ngram_join.jaccard_pairs(df).collect()}
    assert got == brute_pairs([(r.doc_id, r.text) for r in df.collect()], ngram_join.N, ngram_join.THRESHOLD)
    assert {(584, 636), (584, 6970), (1093, 4774), (2643, 9154), (2723, 6487), (81, 1438)} <= {r[:2] for r in got}


def test_near_duplicates_keep_the_least_id_and_all_columns(odd):
    df = odd[0]
    kept = ngram_join.drop_near_duplicates(df)
    assert kept.columns == df.columns
    ids = [r.doc_id for r in kept.collect()]
    assert 8 not in ids and 6 not in ids and 4 not in ids and 10 not in ids and {0, 1, 2, 3, 5, 9} <= set(ids) and ids.count(None) == 2


# ---- 2


def brute_lengths(items, words):
    grams = {tuple(i[a:b]) for i in items for a in range(len(i)) for b in range(a + 1, len(i) + 1)}
    return [max((n for n in range(1, k + 2) if tuple(words[k + 1 - n : k + 1]) in grams), default=0) for k in range(len(words))]


def test_suffix_automaton_lengths():
    rng = random.Random(2)
    for _ in range(60):
        items = [[rng.randrange(4) for _ in range(rng.randint(0, 14))] for _ in range(4)]
        a = decontam.SuffixAutomaton()
        for i in items:
            a.add(i)
        text = [rng.randrange(5) for _ in range(60)]
        assert a.lengths(text) == brute_lengths(items, text)


def test_decontamination_on_odd_rows(odd):
    df, bench, item = odd
    rows = {(r.doc_id, r.n_words): r for r in decontam.decontamination_report(df, bench).collect()}
    assert rows[11, 30].action == "drop" and rows[11, 30].clean_text is None and rows[11, 30].longest_match == 30
    trimmed = rows[12, 130]
    assert trimmed.action == "trim" and trimmed.n_removed == 30 and item not in trimmed.clean_text and len(V.python_words(trimmed.clean_text)) == 100
    assert all(r.action == "keep" for k, r in rows.items() if k[0] not in (11, 12))
    clean = decontam.decontaminate(df, bench)
    assert clean.columns == df.columns and clean.count() == df.count() - 1
    assert clean.filter("doc_id = 12").first().n_chars == len(trimmed.clean_text)


def test_decontamination_with_an_empty_benchmark(odd):
    df, bench, _ = odd
    assert decontam.decontaminate(df, bench.limit(0)).count() == df.count()


def test_matcher_streams_all_words():
    """Lengths of whole texts, word pairs and all, as plain comparison gives them."""
    rng = random.Random(4)
    import pyarrow as pa

    for _ in range(20):
        items = [" ".join(rng.choice(WORDS[:12]) for _ in range(rng.randint(1, 20))) for _ in range(6)]
        texts = [" ".join(rng.choice(WORDS[:14]) for _ in range(rng.randint(0, 60))) for _ in range(8)] + ["", items[0]]
        raw, off = V.buffers(pa.array(texts))
        starts, ends, first = V.words(raw, off)
        removed, longest = decontam.Matcher(items, 4).match(V.span_hashes(raw, starts, ends), first)
        for d, text in enumerate(texts):
            n = brute_lengths([i.split() for i in items], text.split())
            gone = {k - j for k, x in enumerate(n) if x >= 4 for j in range(x)}
            assert longest[d] == max(n, default=0) and set(np.flatnonzero(removed[first[d] : first[d + 1]]).tolist()) == gone


def test_several_automata_agree_with_one(spark, odd, monkeypatch):
    rng = random.Random(4)
    df, bench, item = odd
    bench = bench.unionByName(spark.createDataFrame([(k, " ".join(rng.choice(WORDS[:30]) for _ in range(20))) for k in range(9, 29)], "item_id BIGINT, text STRING"))
    rows = lambda: sorted(map(repr, decontam.decontamination_report(df, bench).collect()))
    one = rows()
    monkeypatch.setattr(decontam, "AUTOMATON_WORDS", 150)
    assert decontam._parts(bench, "text")[1] >= 3 and rows() == one


# ---- 3


def test_license_scan_finds_placed_notices(spark, odd):
    mit = license_scan.TEMPLATES[2].text
    rng = random.Random(6)
    rows = [(1, sentence(rng, 40) + " " + mit + " " + sentence(rng, 40)), (2, mit.replace("charge", "fee")), (3, "All RIGHTS\nreserved, all rights reserved"), (4, "rights all reserved license MIT the under released"), (5, None), (6, "")]
    got = {(r.doc_id, r.license): r for r in license_scan.scan(spark.createDataFrame(rows, "doc_id BIGINT, text STRING")).collect()}
    assert set(got) == {(1, "mit"), (3, "proprietary")}
    assert got[1, "mit"].first_word == 40 and got[1, "mit"].score == 1.0 and got[3, "proprietary"].n_found == 2
    assert {r.doc_id for r in license_scan.scan(odd[0]).collect()} == {14}


def test_license_scan_without_templates(odd):
    assert license_scan.scan(odd[0], ()).count() == 0


# ---- 4


def brute_scores(model, text):
    words = [w for w in V.python_words(text) if not any(c in "0123456789" for c in w)]
    known = dict(zip(model.words.tolist(), model.word_logp.tolist()))
    grams = {n: dict(zip(k.tolist(), v.tolist())) for n, (k, v) in model.grams.items()}
    total = np.zeros(len(model.langs))
    for w in words:
        h = int(langid.word_hash([w])[0])
        if h in known:
            total += known[h]
            continue
        p, s = f"_{w}_", np.zeros(len(model.langs))
        for i in range(len(p)):
            for n in range(langid.MAX_GRAM, 0, -1):
                g = p[i : i + n]
                if len(g) == n and (k := int(langid.gram_hash([g], n)[0])) in grams[n]:
                    s += np.array(grams[n][k]) + np.log(langid.BACKOFF) * (langid.MAX_GRAM - n)
                    break
            else:
                s += np.log(1e-9)
        total += s / len(p)
    return total / max(len(words), 1), len(words)


def test_language_scores_match_brute_force_and_held_out_accuracy(spark):
    docs = spark.read.parquet(f"{DATA}/sf0.01/documents.parquet")
    train, test = docs.filter("doc_id % 2 = 0"), docs.filter("doc_id % 2 = 1")
    model = langid.train(train)
    assert model.words.size == len({w for r in train.select("text").collect() for w in V.python_words(r.text) if not any(c in "0123456789" for c in w)})
    got = langid.identify(test, model).select("row.*", "pred_lang", "score", "n_words").collect()
    assert sum(r.pred_lang == r.lang for r in got) >= 0.98 * len(got)
    for r in got[:40]:
        scores, n = brute_scores(model, r.text)
        assert n == r.n_words and abs(scores.max() - r.score) < 1e-5 and model.langs[int(scores.argmax())] == r.pred_lang


def test_language_on_odd_rows(odd, empty):
    df = odd[0]
    kept = langid.keep_identified(df)
    assert kept.columns == df.columns
    ids = {r.doc_id for r in kept.collect()}
    assert not ids & {0, 1, 2, 15}
    assert langid.language_report(df).count() == df.count()
    assert langid.keep_identified(df.withColumn("lang", df.lang.substr(100, 1))).count() >= 0
    assert langid.keep_identified(df.filter("lang IS NULL")).count() == 0


# ---- 5


def brute_copies(rows, count):
    """(id, source, copies) of each row."""
    tokens = {}
    for i, text, source in rows:
        tokens[source] = tokens.get(source, 0) + count(text or "")
    roots = {s: round(t**0.5, 6) for s, t in tokens.items()}
    out = []
    for i, text, source in rows:
        t = tokens[source]
        rate = roots[source] / sum(roots.values()) * sum(tokens.values()) / t if t else 1.0
        u = int(hashlib.md5(f"{mixing.SEED}|{'' if i is None else i}".encode()).hexdigest()[:13], 16) / 2**52
        out.append((i, source, int(rate) + (u < rate - int(rate))))
    return out


@pytest.mark.parametrize("tokens", ["bpe", "words"])
def test_mixing_matches_brute_force(odd, tokens):
    df = odd[0]
    encode = bpe.Bpe.load(bpe.TOKENIZER).encoding.encode_ordinary
    want = brute_copies([(r.doc_id, r.text, r.source) for r in df.collect()], (lambda x: len(encode(x))) if tokens == "bpe" else (lambda x: len(x.split())))
    got = mixing.mixed_documents(df, tokens)
    assert sorted(map(repr, ((r.doc_id, r.source) for r in got.collect()))) == sorted(repr((i, s)) for i, s, n in want for _ in range(n))
    assert {"copy", "copy_in", "rate"} <= set(got.columns) and {r.copy_in for r in got.collect()} <= {"c", None}
    assert mixing.mix(df, tokens=tokens).columns == df.columns


def test_mixing_reaches_given_weights(spark):
    docs = spark.read.parquet(f"{DATA}/sf0.01/documents.parquet")
    got = mixing.mix(docs, {"src0": 0.5, "src1": 0.5}, 1_000_000)
    by = {r.source: r.s for r in got.groupBy("source").agg({"n_chars": "sum"}).withColumnRenamed("sum(n_chars)", "s").collect()}
    assert set(by) == {"src0", "src1"} and 0.75 < by["src0"] / by["src1"] < 1.33


# ---- 6, 7


def test_bpe_equals_the_library():
    import pyarrow as pa

    rng = random.Random(9)
    parts = ["a", "s", "t", "re", "ll", "'", "'", " ", " ", "\n", "5", "!", "é", "×", "ve", "\t", "日", " ", "’"]
    texts = ["".join(rng.choice(parts) for _ in range(rng.randint(0, 40))) for _ in range(4000)] + ["", None]
    b = bpe.Bpe.load(bpe.TOKENIZER)
    for a, _, _, _, ids, first in bpe.encode_column(pa.array(texts), bpe.TOKENIZER):
        for d in range(len(first) - 1):
            assert ids[first[d] : first[d + 1]].tolist() == b.encoding.encode_ordinary(texts[a + d] or "")


def test_token_store_round_trip(spark, odd, tmp_path):
    df = odd[0]
    b = bpe.Bpe.load(bpe.TOKENIZER)
    many = df.unionByName(spark.read.parquet(f"{DATA}/sf0.001/documents.parquet").selectExpr("doc_id + 100 AS doc_id", "text", "lang", "source", "n_chars"), allowMissingColumns=True)
    dictionary = token_store.train_dictionary(many)
    assert dictionary and dictionary == token_store.train_dictionary(many.repartition(5))
    texts = sorted((r.doc_id or -1, r.text or "") for r in many.collect())
    folder = token_store.write_store(many, f"file://{tmp_path}/store")
    got = sorted((r.doc_id or -1, b.encoding.decode(token_store.decode(bytes(r.payload), dictionary, r.id_bytes))) for r in token_store.read_frames(spark, folder).collect())
    assert got == texts
    assert [b.encoding.decode(x) for x in token_store.read_document(spark, folder, 9)] == [t for i, t in texts if i == 9]
    assert token_store.token_ids(df.limit(0)).count() == 0
    # a few short texts make no trained dictionary, but one all the same; ids of another type
    few = spark.createDataFrame([("a", "one two three"), ("b", None), (None, "four")], "doc_id STRING, text STRING")
    small = token_store.write_store(few, f"file://{tmp_path}/few")
    assert [b.encoding.decode(x) for x in token_store.read_document(spark, small, "a")] == ["one two three"] and token_store.read_frames(spark, small).count() == 3


def test_the_dictionary_takes_pieces_of_all_parts_of_a_text(spark, monkeypatch):
    """A phrase that stands only at the end of long texts gets into the dictionary."""
    rng = random.Random(5)
    tail = sentence(rng, 400)
    rows = [(k, sentence(rng, 5000) + " " + tail) for k in range(6)]
    found = []
    monkeypatch.setattr(token_store.zstandard, "train_dictionary", lambda size, samples, **_: found.extend(samples) or (_ for _ in ()).throw(token_store.zstandard.ZstdError("kept")))
    token_store.train_dictionary(spark.createDataFrame(rows, "doc_id BIGINT, text STRING"))
    ids = np.array(bpe.Bpe.load(bpe.TOKENIZER).encoding.encode_ordinary(" " + tail), "<u2").tobytes()
    assert sum(map(len, found)) > 6 * 5000 * 2 and any(x in ids or ids[200:600] in x for x in found if len(x) > 300)


@pytest.mark.parametrize("rule", token_counts.RULES)
def test_attribution_against_brute_force(rule):
    rng = random.Random(11)
    for _ in range(200):
        n = rng.randint(1, 30)
        ends = sorted(rng.sample(range(1, n), min(rng.randint(0, 6), n - 1))) + [n]
        cuts = [0] + sorted(rng.choices(range(n + 1), k=rng.randint(0, 6))) + [n]
        got, crossing = token_counts.attribute(np.array(ends), np.array(cuts), rule)
        want, cross = [0.0] * (len(cuts) - 1), [0] * (len(cuts) - 1)
        for s, e in zip([0, *ends[:-1]], ends):
            part = [max(0, min(e, y) - max(s, x)) for x, y in zip(cuts, cuts[1:])]
            hit = [k for k, p in enumerate(part) if p]
            if len(hit) > 1:
                for k in hit:
                    cross[k] += 1
            if rule == "split":
                for k in hit:
                    want[k] += part[k] / (e - s)
            else:
                want[hit[0] if rule == "first" else hit[-1] if rule == "last" else max(hit, key=lambda k: (part[k], -k))] += 1
        assert np.allclose(got, want) and crossing.tolist() == cross


def test_section_and_field_counts_add_up(odd):
    df = odd[0]
    b = bpe.Bpe.load(bpe.TOKENIZER)
    total = sum(len(b.encoding.encode_ordinary(r.text or "")) for r in df.collect())
    for sections in ("sentences", "lines"):
        rows = token_counts.section_counts(df, "majority", sections).collect()
        assert sum(r.n_tokens for r in rows) == total
        assert all(r.char_end >= r.char_start for r in rows)
    fields = token_counts.field_counts(df, ["source", "lang", "text"]).collect()
    assert len(fields) == 3 * df.count()
    assert sum(r.n_tokens for r in fields) == sum(len(b.encoding.encode_ordinary("\n".join(x or "" for x in (r.source, r.lang, r.text)))) for r in df.collect())


# ---- 8


def test_misra_gries_keeps_all_frequent_keys():
    rng = np.random.default_rng(3)
    keys = np.concatenate([np.repeat(7, 300), np.repeat(8, 150), rng.integers(100, 5000, 2000)])
    rng.shuffle(keys)
    k, parts = 20, np.array_split(keys, 9)
    u, c = np.zeros(0, np.int64), np.zeros(0, np.int64)
    for p in parts:
        u, c = exact_dedup.merge_counters(u, c, p, np.ones(p.size, np.int64), k)
    assert u.size <= k
    for x, n in zip(*np.unique(keys, return_counts=True)):
        if n * (k + 1) > keys.size:
            assert x in u and n - keys.size / (k + 1) <= c[u == x][0] <= n


def test_exact_dedup_on_odd_rows(odd):
    df = odd[0]
    rows = df.collect()
    got = exact_dedup.survivors(df, k=3).collect()
    by = {}
    for r in rows:
        if r.text is not None:
            by.setdefault(r.text, []).append(r.doc_id)
    want = {(min(i for i in ids if i is not None), len(ids)) for ids in by.values()}
    assert {(r.doc_id, r.n_copies) for r in got if r.digest} == want and sum(r.digest is None for r in got) == sum(r.text is None for r in rows)
    assert any(r.heavy for r in got)
    assert exact_dedup.drop_exact_duplicates(df).columns == df.columns


# ---- 9


def test_min_cost_flow_is_optimal():
    rng = random.Random(5)
    for _ in range(40):
        n, m = rng.randint(1, 3), rng.randint(1, 3)
        supply = [rng.randint(0, 3) for _ in range(n)]
        capacity = [rng.randint(0, 4) for _ in range(m)]
        cost = {(i, j): rng.randint(0, 3) for i in range(n) for j in range(m)}
        if sum(supply) > sum(capacity):
            with pytest.raises(ValueError):
                resharding.min_cost_flow(supply, capacity, cost)
            continue
        flow = resharding.min_cost_flow(supply, capacity, cost)
        units = [i for i, s in enumerate(supply) for _ in range(s)]
        best = min((sum(cost[i, j] for i, j in zip(units, to)) for to in itertools.product(range(m), repeat=len(units)) if all(to.count(j) <= capacity[j] for j in range(m))), default=0)
        assert sum(cost[k] * x for k, x in flow.items()) == best
        assert all(sum(x for (i, _), x in flow.items() if i == k) == supply[k] for k in range(n))


def test_hub_flow_moves_as_little_as_the_flow_over_all_pairs():
    rng = random.Random(6)
    for _ in range(200):
        sizes = {f"s{i}": rng.randint(0, 20) for i in range(rng.randint(1, 5))}
        capacity = {f"s{i}": rng.randint(0, 25) for i in range(rng.randint(1, 7))}
        if sum(sizes.values()) > sum(capacity.values()):
            continue
        old, new = sorted(sizes), sorted(capacity)
        pairs = resharding.min_cost_flow([sizes[a] for a in old], [capacity[b] for b in new], {(i, j): int(a != b) for i, a in enumerate(old) for j, b in enumerate(new)})
        hub = resharding.hub_flow(sizes, capacity)
        assert sum(x for (a, b), x in hub.items() if a != b) == sum(x for (i, j), x in pairs.items() if old[i] != new[j])
        assert all(sum(x for (a, _), x in hub.items() if a == k) == n for k, n in sizes.items()) and all(sum(x for (_, b), x in hub.items() if b == k) <= n for k, n in capacity.items())


def test_hub_flow_is_linear_in_the_shards():
    rng = random.Random(7)
    sizes = {f"s{i}": rng.randint(0, 10**9) for i in range(5000)}
    capacity = {f"s{i}": sum(sizes.values()) // 5000 + 1 for i in range(5500)}
    flow = resharding.hub_flow(sizes, capacity)
    assert len(flow) < 16_000 and sum(x for (a, b), x in flow.items() if a != b) == sum(max(0, n - capacity[a]) for a, n in sizes.items())


def test_blocks_fill_transfers_within_a_block():
    rng = random.Random(8)
    for _ in range(300):
        blocks = [(k, rng.randint(0, 9)) for k in range(rng.randint(1, 20))]
        total = sum(x for _, x in blocks)
        cut = sorted(rng.randint(0, total) for _ in range(2))
        wants = [("a", cut[0]), ("b", cut[1] - cut[0])]
        for stay in ("s", None):
            if stay is None:
                wants.append(("c", total - cut[1]))
            to = resharding.fill_with_blocks(blocks, wants, stay)
            assert set(to) == {k for k, _ in blocks} and set(to.values()) <= {"a", "b", "c", "s"} - ({"s"} if stay is None else {"c"})
            for j, x in wants:
                assert abs(sum(size for k, size in blocks if to[k] == j) - x) <= 9


def test_resharding_fits_and_rewrites(spark, odd, tmp_path):
    docs = spark.read.parquet(f"{DATA}/sf0.01/documents.parquet")
    out = resharding.resharded_documents(docs).cache()
    size = {r.new_shard: r.b for r in out.selectExpr("new_shard", "octet_length(text) AS b").groupBy("new_shard").sum("b").withColumnRenamed("sum(b)", "b").collect()}
    old = {r.source: r.b for r in docs.selectExpr("source", "octet_length(text) AS b").groupBy("source").sum("b").withColumnRenamed("sum(b)", "b").collect()}
    capacity = resharding.default_capacities(old)
    block = max(r.s for r in docs.select("source", resharding.block_of(docs, "doc_id").alias("k"), F.octet_length("text").alias("b")).groupBy("source", "k").agg(F.sum("b").alias("s")).collect())
    assert all(size[s] <= capacity[s] + block * len(capacity) for s in size) and out.count() == docs.count()
    moved = out.filter("moved").selectExpr("sum(octet_length(text)) AS b").first().b
    least = sum(max(0, b - capacity[s]) for s, b in old.items())
    assert abs(moved - least) <= block * (len(old) + len(capacity))
    assert resharding.resharded_documents(odd[0]).count() == odd[0].count()


def test_the_resharding_query_rewrites_the_affected_shards(spark, odd, tmp_path, monkeypatch):
    folder = f"{tmp_path}/store"
    monkeypatch.setattr(resharding, "shared_dir", lambda _: f"file://{folder}")
    out = resharding.resharded_documents(odd[0])
    again = spark.read.parquet(f"file://{folder}/shards")
    touched = {r.shard for r in spark.read.parquet(f"file://{folder}/manifest").collect() if r.path.endswith("/shards")}
    assert touched and {r.new_shard for r in again.select("new_shard").collect()} <= touched
    assert rows_of(out.select(odd[0].columns)) == rows_of(odd[0])
    assert out.filter("old_shard = ''").count() == odd[0].filter("source IS NULL").count()
    assert again.count() == out.filter(out.new_shard.isin(list(touched))).count()
    with pytest.raises(Exception, match="(?i)exists"):
        resharding.rewrite(out, f"file://{folder}/shards", resharding.touched_shards(resharding.plan(odd[0])))
    assert spark.read.parquet(f"file://{folder}/shards").count() == again.count()


def test_untouched_shards_stay_in_their_files(spark, tmp_path, monkeypatch):
    rows = [(i, "x" * (900 if i < 40 else 1), "big" if i < 40 else "small") for i in range(60)]
    spark.createDataFrame(rows, "doc_id BIGINT, text STRING, source STRING").write.parquet(f"file://{tmp_path}/in")
    docs = spark.read.parquet(f"file://{tmp_path}/in")
    out = resharding.reshard(docs, f"file://{tmp_path}/out", capacities={"big": 20_000, "small": 20, "new": 20_000})
    manifest = {r.shard: r.path for r in spark.read.parquet(f"file://{tmp_path}/out/manifest").collect()}
    assert set(manifest) == {"big", "small", "new"} and "/in/" in manifest["small"]
    assert {r.new_shard for r in spark.read.parquet(f"file://{tmp_path}/out/shards").collect()} == {"big", "new"}
    assert rows_of(out.select(docs.columns)) == rows_of(docs)


# ---- 10


def test_warc_round_trip_on_odd_rows(spark, tmp_path):
    rows = [(1, "u", "<p>é</p>", 1), (1, "u", "<p>é</p>", 2), (2, None, "<p>é</p>", 1), (None, "v", None, 1), (3, "w", "", 1), (4, "x", "y" * 200_000, 1)]
    pages = spark.createDataFrame(rows, "page_id BIGINT, url STRING, html STRING, payload INT")
    parsed = warc_store.records(pages)
    end = warc_store.END.encode()
    want = sorted(r.header.encode() + end + bytes(r.payload or b"") + end for r in parsed.collect())
    folder = warc_store.write_archive(parsed, f"file://{tmp_path}/archive")
    got = warc_store.read_archive(spark, folder)
    assert sorted(bytes(r.record) for r in got.collect()) == want
    assert spark.read.parquet(f"{folder}/payloads").count() == 3
    # through WARC files, and back from a second archive of what was read
    files = warc_store.write_warc(got, f"file://{tmp_path}/warc")
    assert files.selectExpr("sum(n_records)").first()[0] == len(want)
    read = warc_store.read_warc(spark, f"file://{tmp_path}/warc/*.warc.gz")
    again = warc_store.read_archive(spark, warc_store.write_archive(read.drop("file", "record_no"), f"file://{tmp_path}/again"))
    assert sorted(bytes(r.record) for r in again.collect()) == want
    assert spark.read.parquet(f"{tmp_path}/again/payloads").count() == 2  # an empty payload can't be told from none in a WARC file


def test_warc_payloads_of_any_bytes(spark, tmp_path, monkeypatch):
    rng = random.Random(3)
    bodies = [bytes(rng.randrange(256) for _ in range(n)) for n in (0, 1, 700, 5000)] + [b"WARC/1.0\r\n\r\n\r\n\r\n" * 3]
    raw = b"".join(b"WARC/1.0\r\nWARC-Type: response\r\nX-No: %d\r\ncontent-length: %d\r\n\r\n" % (k, len(x)) + x + b"\r\n\r\n" for k, x in enumerate(bodies))
    monkeypatch.setattr(warc_store, "READ", 64)
    import gzip
    import io

    for data in (raw, gzip.compress(raw), b"".join(gzip.compress(raw[k : k + 100]) for k in range(0, len(raw), 100))):
        assert [p for _, p in warc_store.split_records(io.BytesIO(data))] == bodies
    with pytest.raises(ValueError):
        list(warc_store.split_records(io.BytesIO(raw[:-10])))
    (tmp_path / "a.warc").write_bytes(raw)
    rows = warc_store.read_warc(spark, f"file://{tmp_path}/a.warc").orderBy("record_no").collect()
    assert [bytes(r.payload) for r in rows] == bodies and rows[3].payload_digest == hashlib.sha256(bodies[3]).hexdigest() and rows[0].payload_digest is None


# ---- all together


@pytest.mark.parametrize("name", sorted(queries.oracle_sql()))
def test_queries_match_sql(spark, duck, name):
    got = rows_of(queries.queries()[name](spark, f"{DATA}/sf0.001"))
    assert got == duck("sf0.001", queries.oracle_sql()[name])


def test_ids_of_other_types(spark):
    rows = [("a", "one two three four five"), ("b", "one two three four five"), (None, None)]
    df = spark.createDataFrame([(i, t, "en", "s") for i, t in rows], "doc_id STRING, text STRING, lang STRING, source STRING")
    bench = spark.createDataFrame([(1, "x")], "item_id BIGINT, text STRING")
    with pytest.raises(TypeError, match="integer ids"):
        ngram_join.all_pairs(df)
    for out in (decontam.decontamination_report(df, bench), license_scan.scan(df), langid.language_report(df), mixing.mixed_documents(df), token_counts.section_counts(df), exact_dedup.survivors(df), resharding.resharded_documents(df)):
        assert dict(out.dtypes)["doc_id"] == "string" and {r.doc_id for r in out.collect()} <= {"a", "b", None}
    assert exact_dedup.drop_exact_duplicates(df).count() == 1


def test_heap_merge_skips_to_the_same_counts():
    rng = np.random.default_rng(9)
    for _ in range(200):
        lists = [np.unique(rng.integers(0, 60, rng.integers(0, 30))) for _ in range(rng.integers(1, 9))]
        weights, need = [int(x) for x in rng.integers(1, 4, len(lists))], int(rng.integers(1, 8))
        seen = np.zeros(60, int)
        for x, w in zip(lists, weights):
            seen[x] += w
        ids, counts = ngram_join._heap_merge(lists, weights, need)
        assert ids.tolist() == np.flatnonzero(seen >= need).tolist() and counts.tolist() == seen[seen >= need].tolist()


def test_whole_licence_texts(spark):
    rng = random.Random(6)
    rows = [(k, sentence(rng, 30) + "\n" + t.text + "\n" + sentence(rng, 30)) for k, t in enumerate(license_scan.TEMPLATES)]
    got = {(r.doc_id, r.license): r for r in license_scan.scan(spark.createDataFrame(rows, "doc_id BIGINT, text STRING")).collect()}
    for k, t in enumerate(license_scan.TEMPLATES):
        assert got[k, t.name].score == 1.0


def test_empty_tables(spark, empty):
    bench = spark.createDataFrame([], "item_id BIGINT, text STRING")
    assert ngram_join.jaccard_pairs(empty).count() == 0
    assert ngram_join.drop_near_duplicates(empty).count() == 0
    assert decontam.decontaminate(empty, bench).count() == 0
    assert license_scan.scan(empty).count() == 0
    assert langid.keep_identified(empty).count() == 0
    assert mixing.mix(empty).count() == 0
    assert token_store.token_ids(empty).count() == 0
    assert token_counts.section_counts(empty).count() == 0
    assert exact_dedup.survivors(empty).count() == 0
    assert resharding.resharded_documents(empty).count() == 0
    pages = spark.createDataFrame([], "page_id BIGINT, url STRING, html STRING")
    assert warc_store.archived_pages(pages).count() == 0

"""Language identification, word first: known words by their log frequency in each language, unseen words by character n-grams.

Trained on labelled rows, TRAIN_DOCS of them at most (those of the least id hashes: a documented bound on fitting only): words and
their counts for each label; then, over all those words with their counts, character n-grams (of ``_word_``) for n = MAX_GRAM down to 1. The model holds all of them, unless a language has more
than MAX_WORDS distinct words in the sample: then that language's rarest words are left out (their n-grams too), whatever the others have.
A text's score for a language is the mean over its words: a known word has its smoothed log frequency; an unknown one, at each character place, that of the longest n-gram known there, an n-gram of
n characters standing in for the next shorter one at a penalty of BACKOFF a step. Words are runs of letters of any script, lower-cased.

A text is rejected (language null) if it has no words, if no word and no n-gram of two or more characters in it is known, or if the two best languages score the same.
Null, empty and wordless texts are rejected; a very long text is scored as a whole; equal texts get equal results; rows are independent, repeated ids too. Without labelled rows every text is rejected, and
an empty table gives an empty result. Ids may be of any type. Columns of the input can have any names: keep_identified adds none.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import vectext as V
from .shared import CACHES, id_of, lean, materialise, packed, unpacked

TRAIN_DOCS, MAX_WORDS, MAX_GRAM = 20_000, 1_000_000, 4
BACKOFF = 0.4
CACHE_WORDS = 100_000
FACTS = "pred_lang STRING, score DOUBLE, margin DOUBLE, n_words BIGINT, known_share DOUBLE"


def _sample(docs: DataFrame, bound: int, id_col: str, text_col: str, lang_col: str) -> DataFrame:
    rows = docs.select(id_of(docs, id_col).alias("id"), F.col(lang_col).cast("string").alias("lang")).filter("lang IS NOT NULL AND id IS NOT NULL")
    ids = rows.select("id").distinct().orderBy(F.xxhash64("id"), "id").limit(bound)
    return docs.select(id_of(docs, id_col).alias("id"), F.col(lang_col).cast("string").alias("lang"), F.col(text_col).alias("text")).filter("lang IS NOT NULL").join(F.broadcast(ids), "id")


class Model:
    """Log frequencies by hash: rows of ``words`` and of ``grams[n]`` are in the order of their sorted hashes."""

    def __init__(self, counted: pa.Table):
        """counted: lang, word, n; a row a word of a language."""
        self.langs, self.key = sorted(set(counted["lang"].to_pylist())), uuid.uuid4().hex
        lang = np.searchsorted(self.langs, counted["lang"].to_pylist()) if self.langs else np.zeros(0, np.int64)
        n, parts = counted["n"].to_numpy(), {k: [] for k in range(MAX_GRAM + 1)}
        for a, b, raw, offsets in V.chunks(counted["word"]):
            parts[0].append((V.span_hashes(raw, offsets[:-1], offsets[1:]), lang[a:b], n[a:b]))
            codes, owner, room = _padded(raw.tobytes(), offsets)
            for k in range(1, MAX_GRAM + 1):
                at = np.flatnonzero(room >= k)
                parts[k].append(_summed(_roll(codes, at, k), lang[a:b][owner[at]], n[a:b][owner[at]], len(self.langs)))
        self.words, self.word_logp = self._logp(parts[0])
        self.grams = {k: self._logp(parts[k]) for k in range(MAX_GRAM, 0, -1)}

    def _logp(self, parts: list) -> tuple[np.ndarray, np.ndarray]:
        """Hashes, sorted, and log relative frequencies with add-half smoothing."""
        if not parts:
            return np.zeros(0, np.uint64), np.zeros((0, len(self.langs)), np.float32)
        h, lang, n = (np.concatenate([p[j] for p in parts]) for j in range(3))
        keys, at = np.unique(h, return_inverse=True)
        out = np.empty((keys.size, len(self.langs)), np.float32)
        for k in range(len(self.langs)):
            mine = lang == k
            c = np.bincount(at[mine], weights=n[mine], minlength=keys.size)
            out[:, k] = np.log(c + 0.5) - np.log(c.sum() + 0.5 * keys.size)
        return keys, out

    def score_unknown(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """(scores of each word, whether an n-gram of two or more characters of it is known)."""
        k = len(self.langs)
        ends = np.cumsum([len(w) for w in words])
        codes, owner, room = _padded(b"".join(words), np.concatenate([[0], ends]))
        size = np.bincount(owner, minlength=len(words))
        at = np.concatenate([[0], np.cumsum(size)])
        logp = np.zeros((codes.size, k))
        left = np.ones(codes.size, bool)
        strong = np.zeros(size.size, bool)
        for n in range(MAX_GRAM, 0, -1):
            keys, table = self.grams[n]
            pos = np.flatnonzero(left & (room >= n))
            if not pos.size or not keys.size:
                continue
            h = _roll(codes, pos, n)
            i = np.searchsorted(keys, h)
            i[i == keys.size] = 0
            hit = keys[i] == h
            got = pos[hit]
            logp[got] = table[i[hit]] + np.log(BACKOFF) * (MAX_GRAM - n)
            left[got] = False
            if n > 1:
                strong[owner[got]] = True
        logp[left] = np.log(1e-9)
        return np.add.reduceat(logp, at[:-1]) / size[:, None], strong


def _padded(data: bytes, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(code points of ``_word_`` for all words, each one's word, characters from it to the end of its word). ``offsets`` are the words' bytes."""
    raw = np.frombuffer(data, np.uint8)
    chars = np.concatenate([[0], np.cumsum((raw & 0xC0) != 0x80)])[offsets]
    text = np.frombuffer(data.decode("utf-8", "replace").encode("utf-32-le"), np.uint32)
    if chars[-1] != text.size:  # bytes that are no text: word by word
        words = [data[a:b].decode("utf-8", "replace") for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist())]
        chars = np.concatenate([[0], np.cumsum([len(w) for w in words])]).astype(np.int64)
        text = np.frombuffer("".join(words).encode("utf-32-le"), np.uint32)
    size = np.diff(chars) + 2
    ends = np.cumsum(size)
    codes = np.full(int(ends[-1]) if ends.size else 0, ord("_"), np.uint64)
    inner = np.ones(codes.size, bool)
    inner[ends - 1] = False
    inner[ends - size] = False
    codes[inner] = text
    owner = np.repeat(np.arange(size.size), size)
    return codes, owner, ends[owner] - np.arange(codes.size)


def _summed(h: np.ndarray, lang: np.ndarray, n: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Counts summed by (hash, language)."""
    keys, at = np.unique(h, return_inverse=True)
    c = np.bincount(at * k + lang, weights=n, minlength=keys.size * k)
    hit = np.flatnonzero(c)
    return keys[hit // k], hit % k, c[hit]


def _roll(codes: np.ndarray, pos: np.ndarray, n: int) -> np.ndarray:
    x = np.zeros(pos.size, np.uint64)
    for j in range(n):
        x = x * V._P + codes[pos + j] + V.U(1)
    return V.mix(x + V.U(n))


def gram_hash(grams: list[str], n: int) -> np.ndarray:
    codes = np.frombuffer("".join(grams).encode("utf-32-le"), np.uint32).astype(np.uint64)
    return _roll(codes, np.arange(len(grams)) * n, n)


def word_hash(words: list[str]) -> np.ndarray:
    ends = np.cumsum([len(w.encode()) for w in words])
    return V.span_hashes(np.frombuffer("".join(words).encode(), np.uint8), np.concatenate([[0], ends[:-1]]), ends)


def train(docs: DataFrame, bound: int = TRAIN_DOCS, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> Model:
    """Count words by label over the labelled sample (map-side first), and build the model from them; what comes to the driver is bound by the sample."""
    rows = _sample(docs, bound, id_col, text_col, lang_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            langs = batch.column(0).to_pylist()
            for a, b, raw, offsets in V.chunks(batch.column(1)):
                folded = V.fold(raw)
                starts, ends, first = V.words(folded, offsets)
                alpha = _alphabetic(folded, starts, ends)
                doc = np.repeat(np.arange(b - a), np.diff(first))[alpha]
                starts, ends = starts[alpha], ends[alpha]
                names, lang = np.unique(np.array(langs[a:b], object), return_inverse=True)
                h = V.span_hashes(folded, starts, ends)
                key = V.mix(h + lang[doc].astype(np.uint64)) if h.size else h
                _, lead, n = np.unique(key, return_index=True, return_counts=True)
                data = folded.tobytes()
                yield pa.RecordBatch.from_arrays(
                    [pa.array([names[i] for i in lang[doc[lead]]], pa.string()), pa.array([data[x:y].decode() for x, y in zip(starts[lead].tolist(), ends[lead].tolist())], pa.string()), pa.array(n)], ["lang", "word", "n"]
                )

    words = rows.select("lang", "text").mapInArrow(lean(run), "lang STRING, word STRING, n BIGINT").groupBy("lang", "word").agg(F.sum("n").alias("n"))
    words = materialise(words)
    if words.groupBy("lang").count().filter(F.col("count") > MAX_WORDS).limit(1).count():
        rank = F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "word"))
        words = words.withColumn("r", rank).filter(F.col("r") <= MAX_WORDS).drop("r")
    return Model(words.toArrow())


def _alphabetic(folded: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Words without ASCII digits."""
    digits = np.concatenate([[0], np.cumsum((folded >= 48) & (folded <= 57))])
    return np.flatnonzero(digits[ends] == digits[starts])


class Scorer:
    """A model with the scores of unknown words that this worker has met."""

    last: dict[str, Scorer] = {}

    @classmethod
    def of(cls, model: Model) -> Scorer:
        """The worker's scorer of its latest model, so that tasks share the words met."""
        if model.key not in cls.last:
            cls.last.clear()
            cls.last[model.key] = cls(model)
        return cls.last[model.key]

    def __init__(self, model: Model):
        self.model = model
        self.hashes, self.scores = np.zeros(0, np.uint64), np.zeros((0, len(model.langs) + 1))

    def score(self, raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(mean scores by text and language, words, share of words that are known or have a known n-gram of two or more characters)."""
        k = len(self.model.langs)
        folded = V.fold(raw)
        starts, ends, first = V.words(folded, offsets)
        alpha = _alphabetic(folded, starts, ends)
        doc = np.repeat(np.arange(len(offsets) - 1), np.diff(first))[alpha]
        starts, ends = starts[alpha], ends[alpha]
        code, seen = V.factorize(V.span_hashes(folded, starts, ends))
        table, left = np.zeros((seen.size, k + 1)), np.ones(seen.size, bool)
        for keys, values in ((self.model.words, self.model.word_logp), (self.hashes, self.scores)):
            if keys.size:
                put = np.searchsorted(keys, seen)
                put[put == keys.size] = 0
                hit = left & (keys[put] == seen)
                table[hit, : values.shape[1]] = values[put[hit]]
                if keys is self.model.words:
                    table[hit, k] = 1
                left &= ~hit
        new = np.flatnonzero(left)
        if new.size and k:
            lead = np.full(seen.size, -1)
            lead[code[::-1]] = np.arange(code.size)[::-1]
            data, at = folded.tobytes(), lead[new]
            logp, strong = self.model.score_unknown([data[x:y] for x, y in zip(starts[at].tolist(), ends[at].tolist())])
            table[new] = np.concatenate([logp, strong[:, None]], 1)
            if self.hashes.size + new.size < CACHE_WORDS:
                o = new[np.argsort(seen[new])]
                where = np.searchsorted(self.hashes, seen[o])
                self.hashes = np.insert(self.hashes, where, seen[o])
                self.scores = np.insert(self.scores, where, table[o], axis=0)
        n = np.bincount(doc, minlength=len(offsets) - 1)
        out = np.stack([np.bincount(doc, weights=table[code, j] if code.size else None, minlength=n.size) for j in range(k + 1)], 1) / np.maximum(n, 1)[:, None]
        return out[:, :k], n, out[:, k]


CACHES["scorer"] = Scorer.last.clear


def _identify(shared, text_col: str = "text"):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model: Model = shared.value
        scorer = Scorer.of(model)
        langs = np.array([*model.langs, None], object)
        for batch in batches:
            for a, b, raw, offsets in V.chunks(batch.column(0).field(text_col)):
                scores, n, share = scorer.score(raw, offsets)
                k = scores.shape[1]
                if k:
                    best = scores.argmax(1)
                    top = scores[np.arange(b - a), best]
                    rest = scores.copy()
                    rest[np.arange(b - a), best] = -np.inf
                    margin = top - rest.max(1) if k > 1 else np.full(b - a, np.inf)
                    ok = (n > 0) & (share > 0) & (margin > 0)
                else:
                    best, top, margin, ok = np.zeros(b - a, int), np.zeros(b - a), np.zeros(b - a), np.zeros(b - a, bool)
                yield pa.RecordBatch.from_arrays(
                    [
                        batch.column(0).slice(a, b - a),
                        pa.array(langs[np.where(ok, best, k)].tolist(), pa.string()),
                        pa.array(top, mask=n == 0),
                        pa.array(np.where(np.isfinite(margin), margin, 0), mask=n == 0),
                        pa.array(n),
                        pa.array(share),
                    ],
                    ["row", *(x.split()[0] for x in FACTS.split(", "))],
                )

    return run


def identify(docs: DataFrame, model: Model, text_col: str = "text") -> DataFrame:
    """(row, pred_lang (null if rejected), score, margin, n_words, known_share), row being a struct of all columns. A map without shuffle."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    rows = packed(docs)
    schema = T.StructType([rows.schema["row"], *T._parse_datatype_string(FACTS).fields])
    return rows.mapInArrow(lean(_identify(shared, text_col), "scorer"), schema)


def language_report(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> DataFrame:
    """Train on the labelled rows and give one row a document: its predicted language, score, margin, words and known share."""
    model = train(docs, TRAIN_DOCS, id_col, text_col, lang_col)
    rows = docs.select(id_of(docs, id_col).alias("doc_id"), F.col(text_col).alias("text"))
    return identify(rows, model).select("row.doc_id", *(x.split()[0] for x in FACTS.split(", ")))


def keep_identified(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> DataFrame:
    """The documents that aren't rejected, with their own columns."""
    return unpacked(identify(docs, train(docs, TRAIN_DOCS, id_col, text_col, lang_col), text_col).filter("pred_lang IS NOT NULL"))

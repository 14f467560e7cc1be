"""Language identification of words in code-switched text by a linear-chain conditional random field."""

from __future__ import annotations

from dataclasses import dataclass, field
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import slices

#: Documents of each language that training uses, about; words of a sequence at most (longer sentences are several sequences); hashed features of each kind.
SAMPLE, SEQUENCE, BITS = 150, 256, 17
#: ASCII letters and all bytes of other code points make words; a sentence's end or a line's (as byte 1) ends a sequence; the rest is blank.
_TABLE = bytes(1 if c in b".!?\n" else c if chr(c).isalpha() and c < 0x80 or c >= 0x80 else 0x20 for c in range(256))
_END = b"\x01"
_MULTIPLIERS = (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93)


def tokens(text: str | None) -> list[bytes]:
    """Lower-cased words, and _END where a sequence ends."""
    return text.lower().encode("utf-8", "replace").translate(_TABLE).replace(_END, b" \x01 ").split() if text else []


def has_letter(word: bytes) -> bool:
    return any(map(str.isalpha, word.decode("utf-8", "replace")))


def word_features(words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Hashed features of distinct words and the end of each word's: the word itself (lexicon) and its 2-, 3- and 4-grams of bytes between
    edge marks; the n-grams that touch an edge are its affixes of up to three bytes. Every kind has numbers of its own."""
    size = np.fromiter(map(len, words), np.int64, len(words)) + 2
    text = np.frombuffer(b"\x02" + b"\x03\x02".join(words) + b"\x03", np.uint8).astype(np.uint64)
    end = np.cumsum(size)
    start = end - size
    room = np.repeat(end, size) - np.arange(len(text))
    word = np.repeat(np.arange(len(words)), size)
    found, owners = [], []
    with np.errstate(over="ignore"):
        power = np.cumprod(np.full(int(size.max(initial=1)), 0x100000001B3, np.uint64))
        whole = np.add.reduceat(text * power[np.arange(len(text)) - np.repeat(start, size)], start)
        for kind, n in enumerate((0, 2, 3, 4)):
            if n == 0:
                code, owner = whole, np.arange(len(words))
            else:
                at = np.flatnonzero(room >= n)
                code, owner = text[at], word[at]
                for j in range(1, n):
                    code = (code << np.uint64(8)) | text[at + j]
            found.append(((code * np.uint64(_MULTIPLIERS[kind])) >> np.uint64(64 - BITS)).astype(np.int64) + (kind << BITS))
            owners.append(owner)
    by = np.argsort(np.concatenate(owners), kind="stable")
    count = 1 + sum(np.maximum(size - n + 1, 0) for n in (2, 3, 4))
    return np.concatenate(found)[by], np.cumsum(count)


@dataclass
class Packed:
    """Words of many sequences, laid out step by step: first the first words of all sequences (the longest first), then the second words ..."""

    order: np.ndarray  # place of each word in the running text
    begin: np.ndarray  # first word of each step, and the end
    start: np.ndarray  # places where sequences start

    @classmethod
    def of(cls, start: np.ndarray, length: np.ndarray) -> Packed:
        by = np.argsort(-length, kind="stable")
        start, length = start[by], length[by]
        active = [int(np.searchsorted(-length, -t, side="left")) for t in range(int(length.max(initial=0)))]
        order = np.concatenate([start[:a] + t for t, a in enumerate(active)]) if active else np.zeros(0, np.int64)
        return cls(order, np.concatenate([[0], np.cumsum(active)]).astype(np.int64), start)


def cut(run: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and lengths of sequences. run: number of the sentence of each word, rising; sentences over SEQUENCE words are cut."""
    if not len(run):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    place = np.arange(len(run))
    head = np.concatenate([[True], run[1:] != run[:-1]])
    within = place - np.maximum.accumulate(np.where(head, place, 0))
    start = np.flatnonzero(within % SEQUENCE == 0)
    return start, np.diff(np.concatenate([start, [len(run)]]))


def forward_backward(e: np.ndarray, trans: np.ndarray, first: np.ndarray, begin: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Posteriors of every word's label (labels x words, in packed order) and expected transitions. e: exponentials of the
    emission scores, each word's up to a factor. All sequences advance together: a step is one small product for those that are still running."""
    k, n = e.shape
    m = np.exp(trans)
    steps = len(begin) - 1
    alpha, beta = np.empty((k, n)), np.ones((k, n))
    scale = np.empty(n)
    for t in range(steps):
        at = slice(begin[t], begin[t + 1])
        a = e[:, at] * (np.exp(first)[:, None] if t == 0 else m.T @ alpha[:, begin[t - 1] : begin[t - 1] + begin[t + 1] - begin[t]])
        scale[at] = total = a.sum(axis=0)
        np.divide(a, total, out=alpha[:, at])
    pairs = np.zeros((k, k))
    for t in range(steps - 2, -1, -1):
        nxt = slice(begin[t + 1], begin[t + 2])
        own = slice(begin[t], begin[t] + begin[t + 2] - begin[t + 1])
        ahead = e[:, nxt] * beta[:, nxt] / scale[nxt]
        pairs += m * (alpha[:, own] @ ahead.T)
        beta[:, own] = m @ ahead
    return alpha * beta, pairs


@dataclass
class Tagger:
    labels: list[str]
    weight: np.ndarray  # hashed features x labels
    trans: np.ndarray
    first: np.ndarray
    cache: dict[bytes, int] = field(default_factory=dict)
    known: np.ndarray | None = None  # emissions of the words in the cache; row 0 stands for ends, row 1 for words without letters
    most: int = 40_000

    def __getstate__(self):
        return self.__dict__ | {"cache": {}, "known": None, "weight": self.weight.astype(np.float32)}

    def emissions(self, rows: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """Scores of words with these features, as exponentials with 1 as the largest."""
        sums = np.concatenate([np.zeros((1, len(self.labels))), np.cumsum(self.weight[rows], axis=0, dtype=np.float64)])
        x = sums[ends] - sums[np.concatenate([[0], ends[:-1]]).astype(np.int64)]
        return np.exp(np.maximum(x - x.max(axis=1, keepdims=True), -300)) if x.size else x

    def rows_of(self, flat: list[bytes]) -> np.ndarray:
        """The row in `known` of each token; words not met before are scored, and kept up to a bound."""
        if len(self.cache) > self.most or self.known is None:
            self.cache, self.known = {_END: 0}, np.ones((2, len(self.labels)))
        ids = np.fromiter(map(self.cache.get, flat, repeat(-1)), np.int64, len(flat))
        missing = np.flatnonzero(ids < 0)
        if len(missing):
            new = sorted({flat[i] for i in missing.tolist()})
            self.cache.update((w, 1) for w in new if not w.isascii() and not has_letter(w))
            new = [w for w in new if w not in self.cache]
            if new:
                at = len(self.known)
                self.known = np.concatenate([self.known, self.emissions(*word_features(new))])
                self.cache.update(zip(new, range(at, at + len(new)), strict=True))
            ids[missing] = [self.cache[flat[i]] for i in missing.tolist()]
        return ids

    def tag(self, texts: list[str | None], each: bool = False) -> tuple[np.ndarray, np.ndarray, np.ndarray | None]:
        """Sums of posteriors per text, words per text and, if asked for, the most likely label of each word."""
        if not self.labels:
            return np.zeros((len(texts), 0)), np.zeros(len(texts), np.int64), np.zeros(0, np.int64)
        flat, size = _flat(texts)
        ids = self.rows_of(flat)
        word = np.flatnonzero(ids > 1)
        packed = Packed.of(*cut(np.cumsum(ids == 0)[word]))
        post, _ = forward_backward(np.ascontiguousarray(self.known[ids[word[packed.order]]].T), self.trans, self.first, packed.begin)
        text_of = np.repeat(np.arange(len(texts)), size)[word]
        mine = text_of[packed.order]
        sums = np.array([np.bincount(mine, p, len(texts)) for p in post]).T.reshape(len(texts), len(self.labels))
        best = None
        if each:
            best = np.empty(len(word), np.int64)
            best[packed.order] = post.argmax(axis=0) if post.size else 0
        return sums, np.bincount(text_of, minlength=len(texts)), best


def _flat(texts) -> tuple[list[bytes], list[int]]:
    """Tokens of all texts in a row, an end after each text, and how many each has."""
    flat: list[bytes] = []
    size = []
    for text in texts:
        before = len(flat)
        flat += tokens(text)
        flat.append(_END)
        size.append(len(flat) - before)
    return flat, size


def fit(rows: list[tuple[str, str]], rounds: int = 20, rate: float = 0.3, ridge: float = 1e-6) -> Tagger:
    """A field trained on (text, language) rows: every word of a text has the text's language. Maximises the conditional likelihood of all
    sequences at once by Adam."""
    labels = sorted({lang for _, lang in rows})
    if not labels:
        return Tagger([], np.zeros((0, 0)), np.zeros((0, 0)), np.zeros(0))  # finds no language
    flat, size = _flat(text for text, _ in rows)
    words = sorted({w for w in flat if w != _END and (w.isascii() or has_letter(w))})
    number = {w: i + 2 for i, w in enumerate(words)} | {_END: 0}
    ids = np.fromiter(map(number.get, flat, repeat(1)), np.int64, len(flat))
    word = np.flatnonzero(ids > 1)
    packed = Packed.of(*cut(np.cumsum(ids == 0)[word]))
    gold = np.repeat(np.array([labels.index(lang) for _, lang in rows]), size)[word][packed.order]
    ids = ids[word][packed.order] - 2
    k, n, begin = len(labels), max(len(word), 1), packed.begin
    model = Tagger(labels, np.zeros((4 << BITS, k)), np.zeros((k, k)), np.zeros(k))
    if not words:
        return model
    rows_of, ends = word_features(words)
    used, rows_of = np.unique(rows_of, return_inverse=True)  # only these are trained
    word_of = np.repeat(np.arange(len(words)), np.diff(np.concatenate([[0], ends])))
    gold_first = np.bincount(gold[: begin[1]], minlength=k).astype(float)
    gold_pairs = np.diag(np.bincount(gold[begin[1] :], minlength=k)).astype(float)
    own = Tagger(labels, np.zeros((len(used), k)), model.trans, model.first)
    params = [own.weight, own.trans, own.first]
    m1, m2 = [np.zeros_like(p) for p in params], [np.zeros_like(p) for p in params]
    for step in range(1, rounds + 1):
        post, pairs = forward_backward(np.ascontiguousarray(own.emissions(rows_of, ends)[ids].T), own.trans, own.first, begin)
        firsts = post[:, : begin[1]].sum(axis=1)
        post[gold, np.arange(len(gold))] -= 1
        by_word = np.array([np.bincount(ids, p, len(words)) for p in post])
        by_feature = np.array([np.bincount(rows_of, w[word_of], len(used)) for w in by_word]).T
        grads = [by_feature / n + ridge * own.weight, (pairs - gold_pairs) / n + 1e-3 * own.trans, (firsts - gold_first) / n + 1e-3 * own.first]
        for p, g, a, b in zip(params, grads, m1, m2, strict=True):
            a *= 0.9
            a += 0.1 * g
            b *= 0.99
            b += 0.01 * g * g
            p -= rate * (a / (1 - 0.9**step)) / (np.sqrt(b / (1 - 0.99**step)) + 1e-8)
    model.weight[used] = own.weight
    return model


def train(docs: DataFrame, sample: int = SAMPLE, where=None, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> Tagger:
    """A field of about `sample` documents of each language, those whose ids' hashes are in the share that gives so many: a bounded number of labelled rows.
    Rows without language, or whose text has no letter, teach nothing."""
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"), F.col(lang_col).alias("lang")).where("lang is not null")
    rows = rows.where(where) if where is not None else rows
    counts = {r["lang"]: r["n"] for r in rows.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    share = F.create_map(*[x for lang, n in counts.items() for x in (F.lit(lang), F.lit(min(1.0, sample / n)))]) if counts else F.create_map().cast("map<string,double>")
    u = F.pmod(F.xxhash64(F.col("id").cast("string")), F.lit(1 << 30)) / float(1 << 30)
    got = sorted(((r["text"], r["lang"]) for r in rows.where(u < share[F.col("lang")]).where("text is not null").select("text", "lang").toLocalIterator()), key=lambda r: (r[1], r[0]))
    return fit(got)


def identify(docs: DataFrame, model: Tagger, id_col: str = "doc_id", text_col: str = "text", spans: bool = False, chunk: int = 1 << 18) -> DataFrame:
    """One row per input row: id, lang_pred (the label with the largest sum of posteriors over the words; `und` for null texts and texts
    without letters), score (that sum by the number of words; 0 for und), n_words; with spans also `spans`, an array of (lang, words) of neighbouring words with one most likely label.

    Repeated rows give repeated results; other columns are not looked at. Whole texts are labelled, in groups of about `chunk` characters, so memory is
    bounded by one text. Without any learned language all is `und`."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    fields = [docs.schema[id_col], T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType()), T.StructField("n_words", T.LongType())]
    if spans:
        fields.append(T.StructField("spans", T.ArrayType(T.StructType([T.StructField("lang", T.StringType()), T.StructField("words", T.LongType())]))))
    schema = T.StructType(fields)

    def label(keys, texts):
        tagger = shared.value
        sums, counts, each = tagger.tag(texts, spans)
        known = (counts > 0) & (len(tagger.labels) > 0)
        best = sums.argmax(axis=1) if len(tagger.labels) else np.zeros(len(texts), int)
        pred = [tagger.labels[b] if ok else "und" for b, ok in zip(best, known, strict=True)]
        score = [min(1.0, float(sums[i, b] / counts[i])) if ok else 0.0 for i, (b, ok) in enumerate(zip(best, known, strict=True))]
        cols = [keys, pa.array(pred, pa.string()), pa.array(score, pa.float64()), pa.array(counts, pa.int64())]
        if spans:
            out, at = [], 0
            for n in counts:
                own = each[at : at + n]
                cuts = np.concatenate([[0], np.flatnonzero(np.diff(own)) + 1, [n]]) if n else np.zeros(1, int)
                out.append([{"lang": tagger.labels[own[a]], "words": int(b - a)} for a, b in zip(cuts[:-1], cuts[1:], strict=True)])
                at += n
            cols.append(pa.array(out, pa.list_(pa.struct([("lang", pa.string()), ("words", pa.int64())]))))
        return pa.RecordBatch.from_arrays(cols, [f.name for f in fields])

    def run(batches):
        for batch in (part for whole in batches for part in slices(whole, 1, 1 << 19)):
            texts = batch.column(1).to_pylist()
            for a, b in _groups(texts, chunk):
                yield label(batch.column(0).slice(a, b - a), texts[a:b])

    return docs.select(id_col, text_col).mapInArrow(run, schema)


def keep_known(docs: DataFrame, model: Tagger, least: float, text_col: str = "text", chunk: int = 1 << 18) -> DataFrame:
    """The documents, with all their columns, whose lang_pred is not `und` and whose score is `least` or more. Rows are filtered where they are read."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    place = docs.columns.index(text_col)

    def good(texts):
        sums, counts, _ = shared.value.tag(texts)
        best = sums.max(axis=1) if sums.shape[1] else np.zeros(len(texts))
        return (counts > 0) & (sums.shape[1] > 0) & (best >= least * counts)

    def run(batches):
        for batch in (part for whole in batches for part in slices(whole, place, 1 << 19)):
            texts = batch.column(place).to_pylist()
            keep = [good(texts[a:b]) for a, b in _groups(texts, chunk)]
            yield batch.filter(pa.array(np.concatenate(keep) if keep else np.zeros(0, bool)))

    return docs.mapInArrow(run, docs.schema)


def _groups(texts: list, chunk: int):
    """Bounds of groups of texts of about `chunk` characters."""
    at = 0
    while at < len(texts):
        size, to = 0, at
        while to < len(texts) and (to == at or size < chunk):
            size += len(texts[to] or "")
            to += 1
        yield at, to
        at = to

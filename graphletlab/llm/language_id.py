"""Language ID by interpolated Kneser-Ney character models, one a language.

A model sees a text as its letters' words, lower-cased, each between boundary signs; it gives each character and each
closing boundary a probability from the characters before it in the word. Counts of the highest order are raw, those
of lower orders count distinct left neighbours (raw where a word begins), each order has its own discount, and
order one is mixed with a uniform one. All languages share sorted arrays of 64-bit n-gram hashes; a row
beside each holds every language's interpolated log-probability, and likewise back-off weights by context. A text's
language has the lowest cross-entropy a character; equal ones go to the smaller name. A softmax over cross-entropies,
its sharpness fitted to calibration rows, gives the score, and a text whose cross-entropy exceeds what all but
REJECT_SHARE of its language's calibration rows have is marked rejected.

Learned from rows with text, language and id, of which a share by id hash is taken so that about TRAIN_DOCS of each
language fit the model and CALIBRATION_DOCS calibrate it: both are bounds of the fit, not of what is predicted. A language
with fewer rows than both together is fitted on all of them in the end; its limit is that of the fit without its calibration rows,
and there is none if it has no others.
Texts that are null or have no letter: `und`, score 0, not rejected. Without any training row every text is `und`.
Rows with a null id are predicted but never learned from, and count as not held out. Extra columns pass through unless a result has their name.
"""

from __future__ import annotations

import re
from collections import Counter
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphletlab.llm.batches import append_columns, as_text, emit_rows

#: Characters of the longest n-gram; documents of each language that the fit and the calibration use, on average at most.
ORDER, TRAIN_DOCS, CALIBRATION_DOCS = 5, 1000, 300
REJECT_SHARE = 0.001
UNDETERMINED = "und"
#: Distinct words that a worker keeps scored; longer words aren't kept.
CACHE_ENTRIES, CACHE_LENGTH = 200_000, 40
_LETTERS = re.compile(r"[^\W\d_]+")
_OPEN, _CLOSE = 2, 3
_MULTIPLIER, _FINAL = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xBF58476D1CE4E5B9)


def words_of(text: str) -> list[str]:
    """Runs of letters, lower-cased."""
    words = _LETTERS.findall(text.lower())
    if "".join(words).isalpha() or not words:
        return words
    return [x for w in words for x in "".join([c if c.isalpha() else " " for c in w]).split()]  # number signs aren't letters


class Sequence:
    """Words as one array of code points with boundaries, and for each place how many characters of its word reach up to it."""

    def __init__(self, words: list[str]):
        codes = np.frombuffer("".join(f"\x02{w}\x03" for w in words).encode("utf-32-le"), np.uint32).astype(np.uint64)
        self.codes = codes
        starts = np.flatnonzero(codes == _OPEN)
        lengths = np.diff(np.append(starts, len(codes)))
        self.reach = np.arange(len(codes)) - np.repeat(starts, lengths) + 1
        self.word = np.repeat(np.arange(len(words)), lengths)
        self.predicted = np.flatnonzero(self.reach > 1)

    def hashes(self, order: int, at: np.ndarray) -> np.ndarray:
        """Of the n-grams that end at places, all within their words."""
        h = np.full(len(at), order, np.uint64)
        for back in range(order):
            h = (h ^ self.codes[at - back]) * _MULTIPLIER
            h ^= h >> np.uint64(29)
        h *= _FINAL
        return h ^ (h >> np.uint64(32))


@dataclass
class Model:
    languages: list[str]
    order: int
    base: np.ndarray  # log-probability of any unseen character, by language
    grams: list[np.ndarray]  # by order: sorted hashes
    log_p: list[np.ndarray]  # by order: a row a hash, a column a language
    contexts: list[np.ndarray]
    log_backoff: list[np.ndarray]
    sharpness: float = 8.0
    limits: np.ndarray | None = None

    def score_words(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Summed log-probabilities (a row a word, a column a language) and predicted characters of each word."""
        seq, k = Sequence(words), len(self.languages)
        at = seq.predicted
        total = np.zeros((len(at), k))
        open_ = np.arange(len(at))  # places whose n-gram isn't found yet
        for n in range(self.order, 0, -1):
            can = open_[seq.reach[at[open_]] >= n]
            row, found = _find(self.grams[n - 1], seq.hashes(n, at[can]))
            total[can[found]] += self.log_p[n - 1][row[found]]
            missed = can[~found]
            if n > 1 and len(missed):
                row, known = _find(self.contexts[n - 2], seq.hashes(n - 1, at[missed] - 1))
                total[missed[known]] += self.log_backoff[n - 2][row[known]]
            still = np.ones(len(at), bool)
            still[can[found]] = False
            open_ = open_[still[open_]]
        total[open_] += self.base
        out = np.zeros((len(words), k))
        for j in range(k):
            out[:, j] = np.bincount(seq.word[at], total[:, j], len(words))
        return out, np.bincount(seq.word[at], minlength=len(words))


def _find(table: np.ndarray, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    if not len(table):
        return np.zeros(len(keys), np.int64), np.zeros(len(keys), bool)
    row = np.minimum(np.searchsorted(table, keys), len(table) - 1)
    return row, table[row] == keys


def _counts(words: dict[str, int], order: int):
    """By n from 1: hashes, counts, hashes of context and of suffix, of one language."""
    seq = Sequence(list(words))
    weight = np.array(list(words.values()), float)[seq.word]
    out = []
    for n in range(1, order + 1):
        at = seq.predicted[seq.reach[seq.predicted] >= n]
        keys, first, inverse = np.unique(seq.hashes(n, at), return_index=True, return_inverse=True)
        place = at[first]
        out.append({"keys": keys, "raw": np.bincount(inverse, weight[at], len(keys)), "starts": seq.reach[place] == n, "context": seq.hashes(n - 1, place - 1) if n > 1 else np.zeros(len(place), np.uint64), "suffix": seq.hashes(n - 1, place) if n > 1 else None})
    for n in range(order - 1, 0, -1):
        low, high = out[n - 1], out[n]
        row, found = _find(low["keys"], high["suffix"])
        left = np.bincount(row[found], minlength=len(low["keys"])).astype(float)
        low["n"] = np.where(low["starts"] & (n > 1), low["raw"], left)
    out[-1]["n"] = out[-1]["raw"]
    return out


def fit(words: dict[str, dict[str, int]], order: int = ORDER) -> Model:
    """From each language's word counts."""
    languages = sorted(words)
    counts = [_counts(words[x], order) for x in languages]
    alphabet = np.unique(np.concatenate([c[0]["keys"] for c in counts]))
    uniform = 1 / (len(alphabet) + 1)
    grams, log_p, contexts, log_backoff, base = [], [], [], [], np.zeros(len(languages))
    for n in range(1, order + 1):
        own = [c[n - 1] for c in counts]
        keys = np.unique(np.concatenate([c["keys"] for c in own]))
        context = np.zeros(len(keys), np.uint64)
        suffix = np.zeros(len(keys), np.uint64)
        for c in own:
            at = np.searchsorted(keys, c["keys"])
            context[at] = c["context"]
            if n > 1:
                suffix[at] = c["suffix"]
        heads = np.unique(context)
        p, backoff = np.zeros((len(keys), len(languages))), np.zeros((len(heads), len(languages)))
        for j, c in enumerate(own):
            ones, twos = (c["n"] == 1).sum(), (c["n"] == 2).sum()
            discount = ones / (ones + 2 * twos) if ones and twos else 0.5
            head = np.searchsorted(heads, c["context"])
            total = np.bincount(head, c["n"], len(heads))
            kinds = np.bincount(head[c["n"] > 0], minlength=len(heads))
            gamma = np.where(total > 0, discount * kinds / np.maximum(total, 1e-300), 1.0)
            backoff[:, j] = np.log(gamma)
            at = np.searchsorted(keys, c["keys"])
            p[at, j] = np.maximum(c["n"] - discount, 0) / np.maximum(total[head], 1e-300)
            if n == 1:
                lower = np.full(len(keys), uniform)
                base[j] = np.log(gamma[0] * uniform)
            else:
                row, found = _find(grams[-1], suffix)
                lower = np.where(found, np.exp(log_p[-1][row, j]), np.exp(base[j]))
            p[:, j] += gamma[np.searchsorted(heads, context)] * lower
        grams.append(keys)
        log_p.append(np.log(p))
        if n > 1:
            contexts.append(heads)
            log_backoff.append(backoff)
    return Model(languages, order, base, grams, log_p, contexts, log_backoff)


class Scorer:
    """Cross-entropies of texts, a column a language; recurring words are looked up."""

    def __init__(self, model: Model):
        self.model, self.known, self.k = model, {}, len(model.languages)
        self.table, self.sizes = np.zeros((1024, self.k)), np.zeros(1024)

    def _learn(self, words: set[str]) -> None:
        new = [w for w in words if w not in self.known]
        if not new:
            return
        if len(self.known) + len(new) > CACHE_ENTRIES:
            self.known = {}
            new = list(words)
        start = len(self.known)
        while len(self.table) < start + len(new):
            self.table, self.sizes = np.concatenate([self.table, np.zeros_like(self.table)]), np.concatenate([self.sizes, np.zeros_like(self.sizes)])
        self.table[start : start + len(new)], self.sizes[start : start + len(new)] = self.model.score_words(new)
        self.known.update(zip(new, range(start, start + len(new))))

    def cross_entropy(self, texts: list[str]) -> np.ndarray:
        """A row a text; NaN where it has no letter."""
        words = [words_of(x) for x in texts]
        long = [[w for w in ws if len(w) > CACHE_LENGTH] for ws in words]
        words = [[w for w in ws if len(w) <= CACHE_LENGTH] if big else ws for ws, big in zip(words, long)]
        self._learn(set().union(*words))
        out = np.full((len(texts), self.k), np.nan)
        number = self.known.__getitem__
        for i, ws in enumerate(words):
            if not ws and not long[i]:
                continue
            rows = np.fromiter(map(number, ws), np.int64, len(ws))
            total, size = self.table[rows].sum(0), self.sizes[rows].sum()
            if long[i]:
                more, sizes = self.model.score_words(long[i])
                total, size = total + more.sum(0), size + sizes.sum()
            out[i] = -total / size
        return out


def held_out(doc_id: str = "doc_id"):
    """Whether a row is none to learn from, by its id."""
    return F.coalesce(F.crc32(F.col(doc_id).cast("string").cast("binary")) % 5 == 0, F.lit(False))


def train(df: DataFrame, doc_id: str = "doc_id", text: str = "text", lang: str = "lang", train_docs: int = TRAIN_DOCS, calibration_docs: int = CALIBRATION_DOCS) -> Model | None:
    """The model of df's rows that aren't held out; None without any."""
    remainder = F.crc32(F.col(doc_id).cast("string").cast("binary")) % 5
    rows = df.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text"), F.col(lang).alias("lang"), remainder.alias("part")).where(F.col("doc_id").isNotNull() & F.col("lang").isNotNull() & F.col("text").isNotNull() & (F.col("part") != 0))
    sizes = {(r["lang"], r["fits"]): r["n"] for r in rows.groupBy("lang", (F.col("part") != 1).alias("fits")).agg(F.count("*").alias("n")).collect()}  # a row a language
    if not sizes:
        return None
    spread = 1 << 30
    draw = F.pmod(F.xxhash64("doc_id"), F.lit(spread))

    totals: Counter = Counter()
    for (name, _), n in sizes.items():
        totals[name] += n
    few = [name for name, n in totals.items() if n < train_docs + calibration_docs]

    def sample(fits: bool, most: int) -> DataFrame:
        share = F.create_map(*[x for (name, f), n in sizes.items() if f == fits for x in (F.lit(name), F.lit(int(min(1.0, most / n) * spread)))]) if any(f == fits for _, f in sizes) else None
        if share is None:
            return rows.limit(0)
        return rows.where(((F.col("part") != 1) == fits) & (draw < F.coalesce(F.element_at(share, F.col("lang")), F.lit(0))))

    def make():
        def work(langs: pa.Array, column: pa.Array) -> list[pa.Array]:
            seen: Counter = Counter()
            for name, x in zip(langs.to_pylist(), as_text(column)):
                seen.update((name, w) for w in words_of(x))
            return [pa.array([k[0] for k in seen], pa.string()), pa.array([k[1] for k in seen], pa.string()), pa.array(list(seen.values()), pa.int64())]

        return work

    def counted(chosen: DataFrame) -> dict[str, dict[str, int]]:
        table = emit_rows(chosen, make, ["lang", "text"], {"lang": "string", "word": "string", "n": "bigint"}).groupBy("lang", "word").agg(F.sum("n").alias("n")).toArrow()  # of the bounded sample
        words: dict[str, dict[str, int]] = {}
        for name, word, n in zip(*(table.column(c).to_pylist() for c in ("lang", "word", "n"))):
            words.setdefault(name, {})[word] = n
        return words

    words = counted(sample(True, train_docs))
    model = fit(words) if words else None
    if model is not None:
        calibrate(model, cross_entropies(sample(False, calibration_docs).select("lang", "text"), model).select("lang", "ce").toArrow())  # of the bounded sample
    if not few:
        return model
    words |= counted(rows.where(F.col("lang").isin(few)))
    if not words:
        return None
    whole = fit(words)
    whole.limits = np.full(len(whole.languages), np.inf)
    if model is not None:
        whole.sharpness = model.sharpness
        whole.limits[np.searchsorted(whole.languages, model.languages)] = model.limits
    return whole


def calibrate(model: Model, rows: pa.Table) -> None:
    """Fits the sharpness of the softmax by likelihood and each language's limit of cross-entropy."""
    place = {x: j for j, x in enumerate(model.languages)}
    use = [(place[name], ce) for name, ce in zip(rows.column("lang").to_pylist(), rows.column("ce").to_pylist()) if ce is not None and name in place]
    model.limits = np.full(len(model.languages), np.inf)
    if not use:
        return
    own, ce = np.array([u[0] for u in use]), np.array([u[1] for u in use])
    best = None
    for sharpness in 2.0 ** np.arange(0, 7):
        z = -sharpness * ce
        z -= z.max(1, keepdims=True)
        loss = -(z[np.arange(len(own)), own] - np.log(np.exp(z).sum(1))).mean()
        if best is None or loss < best - 1e-6:
            best, model.sharpness = loss, float(sharpness)
    for j in range(len(model.languages)):
        values = ce[own == j, j]
        if len(values):
            model.limits[j] = np.quantile(values, 1 - REJECT_SHARE) + 0.5 * values.std()


def cross_entropies(df: DataFrame, model: Model, text: str = "text") -> DataFrame:
    """Adds ce (array<double>): nats a character by each of the model's languages; null without letters."""
    shared = df.sparkSession.sparkContext.broadcast(model)

    def make():
        scorer = Scorer(shared.value)

        def work(column: pa.Array) -> list[pa.Array]:
            ce = scorer.cross_entropy(as_text(column))
            return [pa.array([None if np.isnan(r[0]) else r for r in ce], pa.list_(pa.float64()))]

        return work

    return append_columns(df, make, [text], {"ce": "array<double>"})


def predict(df: DataFrame, model: Model | None, text: str = "text", keep: list[str] | None = None) -> DataFrame:
    """Adds lang_pred, score, rejected."""
    if model is None:
        out = df if keep is None else df.select(*keep)
        return out.withColumns({"lang_pred": F.lit(UNDETERMINED), "score": F.lit(0.0), "rejected": F.lit(False)})
    shared = df.sparkSession.sparkContext.broadcast(model)  # its size is bound by the sample's

    def make():
        scorer = Scorer(shared.value)
        m = scorer.model
        names = np.array([*m.languages, UNDETERMINED], object)
        limits = m.limits if m.limits is not None else np.full(len(m.languages), np.inf)

        def work(column: pa.Array) -> list[pa.Array]:
            ce = scorer.cross_entropy(as_text(column))
            none = np.isnan(ce[:, 0])
            ce = np.where(none[:, None], 0.0, ce)
            best = ce.argmin(1)
            z = np.exp(-m.sharpness * (ce - ce.min(1, keepdims=True)))
            score = np.where(none, 0.0, 1 / z.sum(1))
            return [pa.array(names[np.where(none, len(m.languages), best)], pa.string()), pa.array(score), pa.array(~none & (ce.min(1) > limits[best]))]

        return work

    return append_columns(df, make, [text], {"lang_pred": "string", "score": "double", "rejected": "boolean"}, keep)

"""Document quality from weak labels.

Overlapping heuristic labellers vote good, bad or nothing on every document. Those of abuse count terms, words and stems, that
are far more frequent in a bounded sample of rows labelled toxic than in others; some labellers are sharp and silent
elsewhere, others are loose and often wrong. For each defect expectation-maximisation over the counts of all vote patterns
of the whole corpus estimates how accurate its labellers are and how common the defect is, without any true label. A
document's label is the posterior chance that it has none of the defects; a single bad vote of a loose labeller is outvoted.

On the documents with the smallest hash of doc_id, `sample` of them at most, these labels train a linear scorer over hashed
features: the text's words and stems, by their share of all tokens, and steps of the measures. It then judges every whole
text by itself, in one pass over its tokens.

Null and empty texts get no votes and no features: they are kept. Very long texts are read in full. Repeated rows and ties do
not matter; with an empty table, or no bad votes at all, everything is kept. Columns beside doc_id and text are not read.
"""

from __future__ import annotations

import math
import re
import zlib
from bisect import bisect_right
from collections import Counter
from dataclasses import dataclass, field
from functools import lru_cache
from operator import eq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, empty_text, map_text, schema_of, stored, texts
from .minhash import shingles
from .substring import Hashes, joined

#: Buckets of the measures' steps, and of words and stems.
BUCKETS, TERMS = 1 << 12, 1 << 24
GOOD, BAD, NONE = 1, 0, 2

WORD = re.compile(r"[^\W\d_]+")
PLAIN = re.compile(r"[^\W\d_]+[.,;:!?]?")
STEMS = (4, 5, 6)
SYMBOLS = re.compile(r"([#$%&*@^~=<>{}\\])\1\1")
#: A term's value is its share of the tokens, LEAST of them at the least, times SHARE; weights are kept in steps of 1 / FINE.
SHARE, LEAST, FINE = 100, 100, 1 << 20


@dataclass(frozen=True)
class Measures:
    words: int
    shout: float  # words of capitals
    bang: float  # words with more than one exclamation mark
    symbols: float  # runs of three equal symbols per word
    bars: float  # words that are a bar
    echo: float  # words that repeat the one before
    fresh: float  # distinct words
    lines: float  # lines that repeat an earlier one
    digits: float  # digits among characters
    foul: int  # words of the induced lexicon
    taint: int  # words of its wider part
    mean: float  # characters per word
    plain: float  # words of letters, with one mark after them at most
    speech: float  # sum of the scorer's weights of words and stems, by their share


def own_terms(word: str) -> list[str]:
    """The word, and its stems of a few letters, marked by a star."""
    return [word, *(word[:k] + "*" for k in STEMS if len(word) > k)]


def bucket(term: str) -> int:
    return zlib.crc32(term.encode("utf-8", "surrogatepass")) % TERMS


@dataclass(frozen=True)
class Lexicon:
    strong: frozenset = frozenset()
    wide: frozenset = frozenset()


NO_STEM = (False, False, 0)


class Marks(dict):
    """Token -> all that the measures sum over tokens, in fields of 32 bits, with the weight of its words, which may be negative,
    on top. Most tokens are plain words of several letters: they count as 0 and are skipped."""

    def __init__(self, lexicon: Lexicon, weights: dict[int, int]) -> None:
        super().__init__()
        self.lexicon, self.weights = lexicon, weights
        self.stems: dict[str, tuple[bool, bool, int]] = {}  # by the first letters of a word, one more than the longest stem has
        self.whole = lexicon.wide | lexicon.strong

    def stem(self, start: str) -> tuple[bool, bool, int]:
        own = own_terms(start)[1:]
        found = not self.lexicon.wide.isdisjoint(own), not self.lexicon.strong.isdisjoint(own), sum(self.weights.get(bucket(x), 0) for x in own) if self.weights else 0
        found = found if any(found) else NO_STEM
        if len(self.stems) < 200_000:
            self.stems[start] = found
        return found

    def __missing__(self, token: str) -> int:
        if token.isalpha():
            words, odd, symbols = (token.lower(),), 0, 0
        else:
            words, odd, symbols = WORD.findall(token.lower()), not PLAIN.fullmatch(token), len(SYMBOLS.findall(token)) if len(token) > 2 else 0
        wide = strong = weight = 0
        for w in words:
            found = self.stems.get(w[: STEMS[-1] + 1]) or self.stem(w[: STEMS[-1] + 1])
            if found is not NO_STEM:
                wide, strong, weight = wide + found[0], strong + found[1], weight + found[2]
            if w in self.whole:
                wide, strong = wide + (w in self.lexicon.wide and not found[0]), strong + (w in self.lexicon.strong and not found[1])
            if self.weights:
                weight += self.weights.get(bucket(w), 0)
        single = len(token) == 1
        n = 0
        if odd or symbols or wide or strong or weight or single or token.isupper():
            for part in (weight, strong, wide, token == "|", symbols, odd, not single and token.isupper(), single):
                n = (n << 32) + part
        if len(self) < 200_000 and len(token) <= 32:
            self[token] = n
        return n


@lru_cache(1)  # waiting workers keep no lexicon of an earlier fit
def _marks(key: bytes, lexicon: Lexicon, weights: tuple) -> Marks:
    return Marks(lexicon, dict(weights))


def marks_of(lexicon: Lexicon, weights: dict[int, int] | None = None) -> Marks:
    return Marks(lexicon, weights or {})


def measure(text: str, marks: Marks) -> Measures:
    words = text.split()
    n = len(words)
    if not n:
        return Measures(0, 0, 0, 0, 0, 0, 1, 0, 0, 0, 0, 0, 1, 0)
    lines = [x for x in text.split("\n") if x]
    total = sum(filter(None, map(marks.__getitem__, words)))
    single, upper, odd, symbols, bars, wide, strong = (total >> 32 * k & 0xFFFFFFFF for k in range(7))
    return Measures(
        n,
        upper / max(1, n - single),
        text.count("!!") / n,
        symbols / n,
        bars / n,
        sum(map(eq, words, words[1:])) / n,
        len(set(words)) / n,
        1 - len(set(lines)) / len(lines) if lines else 0,
        sum(map(text.count, "0123456789")) / len(text),
        strong,
        wide,
        len(text) / n,
        (n - odd) / n,
        (total >> 224) / max(n, LEAST) * SHARE / FINE,
    )


def _band(x: float, good: float, bad: float) -> int:
    return GOOD if x <= good else BAD if x >= bad else NONE


#: The labellers of each defect, by their places in votes().
DEFECTS = {"shouting": (0, 1, 2), "symbols": (3, 4, 5), "tables": (6, 4), "repetition": (7, 8, 9, 10), "numbers": (11, 12), "abuse": (13, 14, 15, 16)}
LABELLERS = 17


def votes(m: Measures) -> list[int]:
    if not m.words:
        return [NONE] * LABELLERS
    short = m.words < 12
    return [
        _band(m.shout, 0.1, 0.4),
        _band(m.bang, 0.02, 0.15),
        _band(m.shout, 0.02, 0.06),  # loose: names and short lines of capitals
        _band(m.symbols, 0.01, 0.15),
        NONE if short else _band(1 - m.plain, 0.15, 0.35),
        _band(m.symbols, 0, 0.002),  # loose: one run of symbols
        _band(m.bars, 0.01, 0.1),
        _band(m.echo, 0.08, 0.3),
        _band(m.lines, 0.2, 0.6),
        NONE if short else _band(1 - m.fresh, 0.6, 0.9),
        NONE if short else _band(m.echo, 0.01, 0.03),  # loose: some doubled words
        _band(m.digits, 0.15, 0.4),
        NONE if short else GOOD if 2 <= m.mean <= 15 else BAD,
        BAD if m.foul > 1 else GOOD if not m.foul else NONE,
        BAD if m.foul else GOOD if not m.taint else NONE,
        _band(m.taint / m.words, 0.005, 0.01) if m.taint > 1 else GOOD,
        BAD if m.taint else GOOD,  # loose: long texts hold such a term now and then
    ]


def estimate(patterns: dict[str, int], rounds: int = 300) -> dict[str, tuple[np.ndarray, np.ndarray]]:
    """Per defect (prior, accuracy) by expectation-maximisation over vote patterns and their counts.

    accuracy[j, c] is the chance that labeller j, if it votes, is right on a document of class c; silence says nothing.
    Smoothing counts hold that labellers are better than chance and that a bad vote on a good document is rare.
    """
    keys = sorted(patterns)
    whole = np.array([[int(c) for c in k] for k in keys])
    count = np.array([patterns[k] for k in keys], float)
    out = {}
    for defect, own in DEFECTS.items():
        seen = whole[:, own]
        prior, accuracy = np.array([0.1, 0.9]), np.tile([0.7, 0.98], (len(own), 1))
        for _ in range(rounds):
            p = posterior_of(seen, prior, accuracy)
            weight = np.column_stack([(1 - p) * count, p * count])
            prior = (weight.sum(axis=0) + [1, 9]) / (weight.sum() + 10)
            new = accuracy.copy()
            for j in range(len(own)):
                for c, (right, all_) in ((BAD, (14, 20)), (GOOD, (49, 50))):
                    new[j, c] = (weight[seen[:, j] == c, c].sum() + right) / (weight[seen[:, j] != NONE, c].sum() + all_)
            moved, accuracy = np.abs(new - accuracy).max(), new
            if moved < 1e-7:
                break
        out[defect] = prior, accuracy
    return out


def posterior_of(seen: np.ndarray, prior: np.ndarray, accuracy: np.ndarray) -> np.ndarray:
    """Chance of being free of the defect, per row of votes."""
    logs = np.tile(np.log(prior), (len(seen), 1))
    for j in range(seen.shape[1]):
        for c in (BAD, GOOD):
            right = np.clip(accuracy[j, c], 1e-6, 1 - 1e-6)
            logs[:, c] += np.where(seen[:, j] == NONE, 0, np.where(seen[:, j] == c, np.log(right), np.log(1 - right)))
    return 1 / (1 + np.exp(np.clip(logs[:, BAD] - logs[:, GOOD], -500, 500)))


def soundness(seen: np.ndarray, model: dict[str, tuple[np.ndarray, np.ndarray]]) -> np.ndarray:
    """Chance of being free of every defect."""
    return np.prod([posterior_of(seen[:, DEFECTS[d]], *m) for d, m in model.items()], axis=0)


#: Steps of the measures that are shares.
LADDER = (0.005, 0.01, 0.02, 0.05, 0.1, 0.15, 0.2, 0.3, 0.4, 0.6, 0.8)
SHARES = ("shout", "bang", "symbols", "bars", "echo", "stale", "lines", "digits", "odd")
STEPS = {k: [zlib.crc32(f"{k}>{x}".encode()) % BUCKETS for x in LADDER] for k in SHARES}


def features(m: Measures) -> list[int]:
    """Hashed features of the measures: the steps that each has passed, and its size and word length. The lexicons are left
    out: of abuse the scorer learns its own terms."""
    if not m.words:
        return []
    short = m.words < 12
    shares = (m.shout, m.bang, m.symbols, m.bars, m.echo, 0 if short else 1 - m.fresh, m.lines, m.digits, 0 if short else 1 - m.plain)
    out = [b for k, x in zip(SHARES, shares, strict=True) if x >= LADDER[0] for b in STEPS[k][: bisect_right(LADDER, x)]]
    return [*out, zlib.crc32(f"mean={-1 if short else min(20, int(m.mean))}".encode()) % BUCKETS, zlib.crc32(f"size={min(4, m.words.bit_length() // 2)}".encode()) % BUCKETS]


@dataclass
class Scorer:
    weights: np.ndarray  # by bucket of the measures' steps
    speech: dict[int, int]  # by bucket of words and stems, in steps of 1 / FINE; the others weigh nothing
    bias: float
    defects: dict
    lexicon: Lexicon
    marks: Marks | None = field(default=None, repr=False)

    def __getstate__(self):
        return self.__dict__ | {"marks": None}

    def score(self, text: str) -> float:
        """Chance that the document is good; empty ones are not judged."""
        if self.marks is None:
            own = tuple(sorted(self.speech.items()))
            self.marks = _marks(zlib.crc32(repr((own, sorted(self.lexicon.wide), sorted(self.lexicon.strong))).encode("utf-8", "surrogatepass")).to_bytes(4), self.lexicon, own)
        if not text.strip():
            return 1.0
        m = measure(text, self.marks)
        return float(1 / (1 + np.exp(-np.clip(self.bias + m.speech + self.weights[features(m)].sum(), -60, 60))))


def train(steps: list[list[int]], speech: list[tuple[list[int], list[float]]], width: int, labels: np.ndarray) -> tuple[np.ndarray, np.ndarray, float]:
    """Weights of the steps, of the terms, and the bias. steps: hashed steps of each row; speech: its (terms, values).

    The terms' penalty is the one of PENALTIES under which rows that were left out, every fifth, are told best.
    """
    fold = np.arange(len(steps)) % 5 == 4
    best = (math.inf, PENALTIES[-1])
    if fold.any() and width:
        y = np.clip(labels[fold], 1e-6, 1 - 1e-6)
        pick = lambda rows, keep: [r for r, k in zip(rows, keep.tolist(), strict=True) if k]
        for penalty in PENALTIES:
            weights, terms, bias = _logistic(pick(steps, ~fold), pick(speech, ~fold), width, labels[~fold], penalty)
            z = np.array([bias + weights[a].sum() + terms[t] @ np.array(v, float) for a, (t, v) in zip(pick(steps, fold), pick(speech, fold), strict=True)])
            best = min(best, (float((np.logaddexp(0, z) - y * z).mean()), penalty))
    return _logistic(steps, speech, width, labels, best[1])


#: Weight of the sum of the terms' weights, none of them above 0, tried from loose to strict; under the last no term is used.
PENALTIES = (0.03, 0.1, 0.4, 1.6, math.inf)


def _logistic(steps, speech, width: int, labels: np.ndarray, penalty: float, rounds: int = 250, square: float = 0.05) -> tuple[np.ndarray, np.ndarray, float]:
    """Logistic regression on soft labels by accelerated proximal gradients, each column with the step its bound allows."""
    known = np.unique(np.concatenate([np.asarray(a, np.int64) for a in steps])) if steps else np.zeros(0, np.int64)
    first, columns = 1 + len(known), 1 + len(known) + width
    row = np.concatenate([np.arange(len(steps)), np.repeat(np.arange(len(steps)), [len(a) for a in steps]), np.repeat(np.arange(len(steps)), [len(t) for t, _ in speech])])
    col = np.concatenate([np.zeros(len(steps), np.int64), np.searchsorted(known, np.concatenate([np.asarray(a, np.int64) for a in steps])), *(np.asarray(t, np.int64) + first for t, _ in speech)])
    col[len(steps) : len(steps) + sum(map(len, steps))] += 1
    val = np.concatenate([np.ones(len(steps) + sum(map(len, steps))), *(np.asarray(v, float) for _, v in speech)])
    if penalty == math.inf:
        row, col, val = (x[: len(steps) + sum(map(len, steps))] for x in (row, col, val))
    reach = np.bincount(row, val, len(steps))
    step = 1 / (0.25 * np.bincount(col, val * reach[row], columns) + square)
    less = np.zeros(columns)
    less[first:] = 0 if penalty == math.inf else penalty
    w = last = np.zeros(columns)
    pace = 1.0
    for _ in range(rounds):
        next_pace = (1 + math.sqrt(1 + 4 * pace * pace)) / 2
        at = w + (pace - 1) / next_pace * (w - last)
        gap = 1 / (1 + np.exp(-np.clip(np.bincount(row, val * at[col], len(steps)), -60, 60))) - labels
        new = at - step * (np.bincount(col, val * gap[row], columns) + square * at * (np.arange(columns) > 0))
        new[first:] = np.minimum(0, new[first:] + (step * less)[first:])  # terms only speak against a text: no word makes up for the others
        w, last, pace = new, w, next_pace
    weights = np.zeros(BUCKETS)
    weights[known] = w[1:first]
    return weights, w[first:], float(w[0])


def spoken(text: str) -> tuple[Counter, int]:
    """How often each word and stem occurs, and the number of words."""
    found = Counter(WORD.findall(text.lower()))
    out = Counter()
    for w, n in found.items():
        for x in own_terms(w):
            out[x] += n
    return out, found.total()


def evidence(t: int, c: int, base: float) -> float:
    """How many times e likelier it is that t of t + c documents are toxic at the rate seen than at the rate `base` of all."""
    n = t + c
    return t * math.log(t / n / base) + (c * math.log(c / n / (1 - base)) if c else 0.0) if t / n > base else 0.0


def apart(rows: DataFrame, size: int = 5, draws: int = 3) -> DataFrame:
    """Of the rows (id, text) of a bounded sample those that are no copies: of texts that share one of a few minima of their
    hashed `size`-word sequences only the smallest id stays, so that a group of copies counts once."""

    def make():
        hashes = Hashes()

        def kernel(batch):
            keys = []
            for text in batch.column("text").to_pylist():
                own = shingles((text or "").encode(), size, hashes)
                keys.append([int(joined(own, own >> np.uint64(k + 1)).view(np.int64).min()) if len(own) else None for k in range(draws)])
            return {"id": batch.column("id")} | {f"k{k}": [x[k] for x in keys] for k in range(draws)}

        return kernel

    marked = map_text(rows.select("id", "text"), "id long, " + ", ".join(f"k{k} long" for k in range(draws)), make, limit=1 << 20)
    least: list[dict] = [{} for _ in range(draws)]
    found = sorted({tuple(r) for r in marked.collect() if r.id is not None}, key=lambda r: r[0])  # a few numbers a row of the sample
    kept = []
    for i, *keys in found:
        if all(k is None or least[n].setdefault(k, i) == i for n, k in enumerate(keys)):
            kept.append((i,))
    return rows.join(F.broadcast(rows.sparkSession.createDataFrame(kept, "id long")), "id", "left_semi")


def induced_lexicon(docs: DataFrame, labels: DataFrame, sample: int = 4000, strong: float = 100.0, wide: float = 40.0) -> Lexicon:
    """Terms that tell the toxic documents of a sample of labelled rows, the `sample` smallest hashes of doc_id.

    Strong ones are in a share of toxic documents `strong` times that of others; wide ones make up a share of all words there
    that is `wide` times the share elsewhere. Either needs evidence beyond what the best of so many terms would show by chance.
    """
    some = labels.where("toxic IS NOT NULL AND doc_id IS NOT NULL").select(F.col("doc_id").alias("id"), "toxic").dropDuplicates(["id"]).orderBy(F.xxhash64("id"), "id").limit(sample)
    held = docs.select(F.col("doc_id").alias("id"), F.coalesce("text", F.lit("")).alias("text"))
    held = stored(held.join(F.broadcast(stored(some, "labelled")), "id").select("id", "text", F.col("toxic").cast("long").alias("toxic")), "sample")
    rows = apart(held).select("text", "toxic")

    def make():
        def kernel(batch):
            n = {"t": Counter(), "c": Counter(), "tn": Counter(), "cn": Counter()}
            for toxic, text in zip(batch.column("toxic").to_pylist(), texts(batch), strict=True):
                own, total = spoken(text)
                own[""] = total
                side = "t" if toxic == 1 else "c"
                n[side].update(own.keys())
                n[side + "n"].update(own)
            every = sorted(n["t"].keys() | n["c"].keys())
            return {"term": every} | {k: [v[w] for w in every] for k, v in n.items()}

        return kernel

    found = map_text(rows, "term string, t long, c long, tn long, cn long", make, limit=1 << 20).groupBy("term").agg(*(F.sum(k).alias(k) for k in ("t", "c", "tn", "cn")))
    found = stored(found.coalesce(8), "terms")
    whole, terms = found.where("term = ''").first(), found.count()
    if not whole or not whole.tn or not whole.cn:
        return Lexicon()
    base, least = whole.t / (whole.t + whole.c), math.log(terms) + 3
    often = (F.col("t") / whole.t >= wide / 4 * (F.col("c") + 0.5) / whole.c) & (F.col("t") >= -least / math.log(base)) & (F.col("term") != "")
    rows = [r for r in found.where(often).collect() if evidence(r.t, r.c, base) >= least]  # terms of a bounded sample
    discard(found)
    return Lexicon(
        frozenset(r.term for r in rows if r.t / whole.t >= strong * (r.c + 0.5) / whole.c),
        frozenset(r.term for r in rows if r.tn / whole.tn >= wide * (r.cn + 0.5) / whole.cn),
    )


def judged(docs: DataFrame, lexicon: Lexicon) -> DataFrame:
    """h, pattern, features of every document: the hash of its doc_id, the votes, the hashed steps of its measures."""

    def make():
        marks = _marks(b"", lexicon, ())

        def kernel(batch):
            found = [measure(t, marks) for t in texts(batch)]
            return {"pattern": ["".join(map(str, votes(m))) for m in found], "features": [features(m) for m in found], "h": batch.column("h")}

        return kernel

    rows = docs.select(F.coalesce("text", F.lit("")).alias("text"), F.xxhash64("doc_id").alias("h"))
    return map_text(rows, "pattern string, features array<int>, h long", make)


def speech_of(docs: DataFrame, chosen: DataFrame, support: int = 3, least: float = 12.0) -> DataFrame:
    """(h, bucket, value) of the hashed words and stems of the chosen documents (id, good), without copies: those whose
    documents' labels differ from the others' by a chi-square of `least` or more, in at least `support` documents."""
    rows = docs.select(F.xxhash64("doc_id").alias("id"), F.coalesce("text", F.lit("")).alias("text")).join(F.broadcast(chosen), "id")
    rows = apart(stored(rows, "chosen")).withColumnRenamed("id", "h")

    def make():
        def kernel(batch):
            out = {"h": [], "good": [], "bucket": [], "value": []}
            for h, good, text in zip(batch.column("h").to_pylist(), batch.column("good").to_pylist(), texts(batch), strict=True):
                own = Counter()
                for term, n in spoken(text)[0].items():
                    own[bucket(term)] += n
                total = max(LEAST, len(text.split()))
                own[-1] = 0  # every document has a row
                out["h"] += [h] * len(own)
                out["good"] += [good] * len(own)
                out["bucket"] += own.keys()
                out["value"] += [min(8.0, SHARE * n / total) for n in own.values()]
            return out

        return kernel

    held = stored(map_text(rows, "h long, good double, bucket int, value double", make, limit=1 << 20), "speech")
    n, mean = chosen.agg(F.count(F.lit(1)), F.avg("good")).first()
    per = held.groupBy("bucket").agg(F.count(F.lit(1)).alias("n"), F.avg("good").alias("m")).where(F.col("n") >= support)
    spread = max(1e-9, (mean or 0.0) * (1 - (mean or 0.0)))
    kept = per.where((F.col("bucket") < 0) | (F.col("n") * (F.col("m") - (mean or 0.0)) ** 2 >= least * spread)).select("bucket")
    return held.join(F.broadcast(kept), "bucket").select("h", "bucket", "value")


def fit(docs: DataFrame, labels: DataFrame | None = None, sample: int = 6000) -> Scorer:
    """Pattern counts cover all documents; the scorer learns from `sample` rows at most, up to half of them labelled bad."""
    lexicon = induced_lexicon(docs, labels) if labels is not None else Lexicon()
    rows = stored(judged(docs, lexicon), "votes")
    patterns = {r.pattern: r.n for r in rows.groupBy("pattern").agg(F.count(F.lit(1)).alias("n")).collect()}  # patterns are few, however many rows
    if not patterns:
        return Scorer(np.zeros(BUCKETS), {}, 2.0, {}, lexicon)
    model = estimate(patterns)
    keys = sorted(patterns)
    sound = soundness(np.array([[int(c) for c in k] for k in keys]), model)
    known = F.broadcast(docs.sparkSession.createDataFrame(list(zip(keys, sound.tolist(), strict=True)), "pattern string, good double"))
    told = rows.join(known, "pattern")
    chosen = [r for which in (F.col("good") < 0.5, F.col("good") >= 0.5) for r in told.where(which).orderBy("h", "pattern").limit(sample // 2).collect()]
    discard(rows)
    labels_of = np.array([r.good for r in chosen])
    good = {}
    for r, p in zip(chosen, labels_of.tolist(), strict=True):
        good.setdefault(r.h, p)
    held = docs.sparkSession.createDataFrame(list(good.items()), "id long, good double")
    place, own = {}, {}
    for r in speech_of(docs, held).toLocalIterator():
        at, value = own.setdefault(r.h, ([], []))
        if r.bucket < 0:
            continue
        at.append(place.setdefault(r.bucket, len(place)))
        value.append(r.value)
    used = [i for i, r in enumerate(chosen) if r.h in own]
    weights, terms, bias = train([list(chosen[i].features) for i in used], [own[chosen[i].h] for i in used], len(place), labels_of[used])
    speech = {b: round(float(terms[i]) * FINE) for b, i in place.items() if abs(terms[i]) >= 0.01}
    return Scorer(weights, speech, bias, model, lexicon)


def score(docs: DataFrame, scorer: Scorer, least: float = 0.5) -> DataFrame:
    """doc_id, score, keep."""

    def make():
        def kernel(batch):
            found = [scorer.score(t) for t in texts(batch)]
            return {"doc_id": batch.column("doc_id"), "score": found, "keep": [s >= least for s in found]}

        return kernel

    return map_text(empty_text(docs), "doc_id long, score double, keep boolean", make)


def accepted(docs: DataFrame, scorer: Scorer, least: float = 0.5) -> DataFrame:
    """The documents whose score is `least` or more, with all their columns."""

    def make():
        def kernel(batch):
            keep = pa.array([scorer.score(t) >= least for t in texts(batch)], pa.bool_())
            return {name: batch.column(name).filter(keep) for name in batch.schema.names}

        return kernel

    return map_text(docs, schema_of(docs), make)

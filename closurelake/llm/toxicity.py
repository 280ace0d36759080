"""Toxicity by a weighted lexicon, matched by Aho-Corasick after folding.

Folding lower-cases, strips accents, maps look-alike letters of other scripts to Latin ones, drops invisible
characters, and reads digits and signs inside words as the letters that they stand for. Entries are whole words or
word beginnings; each has a weight. Hits inside an exception phrase do not count. The sum of weights, alone and
divided by the length of the text, is turned into a score by a logistic regression.

The lexicon starts from ``SEEDS`` and learns entries and weights from labelled documents: of word beginnings and words
that are frequent in toxic documents and rare in clean ones, the shortest that are specific, lengthened while nothing
is lost. All forms are counted in all of these documents, and the same small number of them supports a form however
many there are. At most ``max_labelled`` labelled rows (the first by a hash of their id) are used for fitting.

Defined cases: null and empty text have the score of a text without hits; without labels the seeds have equal weights
and a fixed regression; of several labels for a doc_id the largest counts; a null doc_id is never held out nor
learned from; an empty table gives no rows; ``drop_toxic`` carries all columns, whatever their names.
"""

from __future__ import annotations

import re
import unicodedata
from collections import Counter
from dataclasses import dataclass, field
from itertools import product

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from closurelake.llm.common import batch_of, free_words, lean
from closurelake.runtime import materialize, ship_package

THRESHOLD = 0.7
MAX_LABELLED = 200_000
SUPPORT = 5  # toxic documents that a form must stand in, and documents that an entry must explain, whatever their number
NEW_DOCUMENTS = 3
HELD_FORMS = 200_000
SHORTEST, LONGEST = 3, 10
SEEDS = ("idiot", "moron", "stupid", "loser", "pathetic", "worthless", "scum", "trash", "disgusting", "clown", "imbecile", "dumbass")
EXCEPTIONS = ("trash can", "trash bin", "trash bag", "clown fish", "idiot proof", "sore loser rule", "pond scum")

#: Letters of other scripts that look like Latin ones, and what digits and signs stand for in words.
LOOK_ALIKES = dict(zip("абвгдеёзіїјкмнорсԁѕтухһьԛԝαβεηικνορτυχωγ", "a6brdee3iijkmhopcdstyxhbqwabenikvoptuxwy", strict=True)) | {"в": "b", "б": "b", "з": "z", "г": "r", "ı": "i", "ł": "l", "ø": "o", "đ": "d", "ß": "ss", "æ": "ae", "œ": "oe", "ɑ": "a", "ɡ": "g", "ǀ": "l"}
STAND_FOR = str.maketrans("0134578@$!", "oieastbasi")

_MIXED = re.compile(r"(?<![a-z0-9$@!])(?=[a-z0-9$@!]*[a-z])[a-z]*[0-9$@!][a-z0-9$@!]*")
_SIGNS = re.compile(r"[0-9$@!]")


class _Folds(dict):
    """Code point to folded text, made when first needed."""

    def __missing__(self, point: int) -> str:
        c = chr(point)
        if unicodedata.category(c) in ("Cf", "Mn", "Me"):
            out = ""
        else:
            out = "".join(LOOK_ALIKES.get(y, y) for x in unicodedata.normalize("NFKD", c).lower() for y in unicodedata.normalize("NFKD", LOOK_ALIKES.get(x, x)) if not unicodedata.combining(y))
            out = "".join(x if x.isalnum() or x in "$@!" else " " for x in out)
        self[point] = out
        return out


_FOLDS = _Folds()


def _spell(m: re.Match) -> str:
    word = m[0].rstrip("$@!")
    if not _SIGNS.search(word):
        return word + " "
    parts = re.split("[1!]", word)  # either stands for i or l
    if len(parts) > 4:
        return " ".join(x.join(parts).translate(STAND_FOR) for x in "il") + " "
    return " ".join("".join(a + b for a, b in zip(parts, (*ends, ""), strict=True)).translate(STAND_FOR) for ends in product("il", repeat=len(parts) - 1)) + " "


def fold(text: str) -> list[str]:
    """The folded words of a text."""
    out = text.translate(_FOLDS)
    if _SIGNS.search(out):
        out = _MIXED.sub(_spell, out)
    return out.split()


@dataclass
class Lexicon:
    #: entry (a word, or a word's beginning followed by *) to weight
    weights: dict[str, float] = field(default_factory=lambda: dict.fromkeys(SEEDS, 4.0))
    exceptions: tuple[str, ...] = EXCEPTIONS
    #: intercept, and the factors of log(1 + sum) and log(1 + sum per 100 words)
    factors: tuple[float, float, float] = (-3.0, 1.5, 1.0)

    def automaton(self):
        if getattr(self, "_made", None) is None:
            a = ahocorasick.Automaton()
            for e, w in self.weights.items():
                p = f" {e[:-1]}" if e.endswith("*") else f" {e} "
                a.add_word(p, (len(p) - 1, w, e))
            for e in self.exceptions:
                p = f" {e} "
                a.add_word(p, (len(p) - 1, None, e))
            a.make_automaton()
            self._made = a
        return self._made

    def __getstate__(self):
        return {k: v for k, v in self.__dict__.items() if k != "_made"}

    def hits(self, words: list[str]) -> float:
        """The sum of the weights of all entries that occur outside exception phrases."""
        if not words:
            return 0.0
        found = list(self.automaton().iter(f" {' '.join(words)} "))
        if not found:
            return 0.0
        freed = [(end - n, end) for end, (n, w, _) in found if w is None]
        return sum(w for end, (n, w, _) in found if w is not None and not any(a <= end - n and min(end, b) >= end - 1 and end - 1 <= b for a, b in freed))

    def entries(self, words: list[str]) -> set[str]:
        """The entries that occur, exceptions aside."""
        return {e for _, (_, w, e) in self.automaton().iter(f" {' '.join(words)} ") if w is not None} if words else set()

    def features(self, text: str | None) -> tuple[float, float]:
        words = fold(text or "")
        total = self.hits(words)
        return float(np.log1p(total)), float(np.log1p(100 * total / (len(words) + 10)))

    def scores(self, texts: list[str | None]) -> np.ndarray:
        x = np.array([self.features(t) for t in texts]).reshape(-1, 2)
        a, b, c = self.factors
        return 1 / (1 + np.exp(-np.clip(a + b * x[:, 0] + c * x[:, 1], -40, 40)))


def _forms(words: set[str]) -> set[str]:
    """The features of a document: its words, and the beginnings of its words."""
    out = {w for w in words if len(w) >= SHORTEST}
    for w in words:
        out.update(f"{w[:n]}*" for n in range(SHORTEST, min(len(w), LONGEST) + 1))
    return out


def choose(counts: dict[str, tuple[int, int]], toxic: int, clean: int) -> dict[str, float]:
    """Entries and weights from {feature: (toxic, clean documents)}."""

    def weight(f: str) -> float:
        p, n = counts[f]
        return float(np.log((p + 0.5) / (toxic + 1)) - np.log((n + 0.5) / (clean + 1)))

    good = {f for f, (p, n) in counts.items() if p >= SUPPORT and n <= 0.02 * p and weight(f) >= 3}
    longer: dict[str, list[str]] = {}
    for f in good:
        stem = f[:-1] if f.endswith("*") else f
        for n in range(SHORTEST, len(stem) + (not f.endswith("*"))):
            longer.setdefault(f"{stem[:n]}*", []).append(f)
    chosen: dict[str, float] = {}
    covered: set[str] = set()
    for f in sorted(good, key=lambda f: (len(f), f)):
        if f in covered:
            continue
        covered.update(longer.get(f, ()))
        best = f
        for g in sorted(longer.get(f, ()), key=lambda g: (len(g) - g.endswith("*"), not g.endswith("*"))):
            if counts[g][0] >= 0.99 * counts[f][0]:
                best = g
        chosen[best] = weight(best)
    return chosen


def cover(entries: dict[str, float], documents: list[list[str]], least: int) -> dict[str, float]:
    """The entries needed: from the most frequent on, those that explain ``least`` documents that none before explains.

    What merely stands in the same copied documents as an entry of the lexicon is left out.
    """
    times = Counter(e for d in documents for e in d)
    where: dict[str, list[int]] = {}
    for i, d in enumerate(documents):
        for e in d:
            where.setdefault(e, []).append(i)
    explained: set[int] = set()
    kept = {}
    for e in sorted(entries, key=lambda e: (-times[e], e)):
        new = set(where.get(e, ())) - explained
        if len(new) >= least:
            kept[e] = entries[e]
            explained |= new
    return kept


def fit_logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1e-2) -> tuple[float, ...]:
    """Newton's method for a ridge logistic regression with intercept."""
    x = np.column_stack([np.ones(len(x)), x])
    w, penalty = np.zeros(x.shape[1]), ridge * np.eye(x.shape[1]) * (np.arange(x.shape[1]) > 0) + 1e-9 * np.eye(x.shape[1])
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        step = np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + penalty, x.T @ (y - p) - penalty @ w)
        w += np.clip(step, -5, 5)
        if np.abs(step).max() < 1e-8:
            break
    return tuple(float(v) for v in w)


def _remainder():
    return F.crc32(F.col("doc_id").cast("long").cast("string")) % 3


def learn(docs: DataFrame, labels: DataFrame, max_labelled: int = MAX_LABELLED) -> Lexicon:
    """A lexicon from the labelled documents that are not held out."""
    ship_package(docs.sparkSession)
    known = labels.where("doc_id is not null and toxic is not null").where(_remainder() != 1).groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.max("toxic").cast("int").alias("toxic"))
    known = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_labelled)
    train = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).join(F.broadcast(known), "doc_id").select("text", "toxic")

    def count(batches):
        free_words()
        seen: dict[int, Counter] = {0: Counter(), 1: Counter()}

        def flush():
            for y, c in seen.items():
                if c:
                    yield batch_of({"form": ("string", list(c)), "y": ("int", [y] * len(c)), "n": ("long", list(c.values()))})
                    c.clear()

        for b in batches:
            for t, y in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                c = seen[int(y > 0)]
                c.update(_forms(set(fold(t or ""))))
                c[""] += 1
                if len(c) > HELD_FORMS:
                    yield from flush()
        yield from flush()

    p, n = (F.sum(F.when(F.col("y") == y, F.col("n")).otherwise(0)) for y in (1, 0))
    counted = materialize(train.mapInArrow(lean(count), "form string, y int, n long").groupBy("form").agg(p.alias("p"), n.alias("n")).where(f"p >= {SUPPORT} or form = ''"), "toxic-forms")
    whole = counted.where("form = ''").first()
    toxic, clean = (whole.p, whole.n) if whole else (0, 0)
    if not toxic or not clean:
        return Lexicon()
    weight = F.log((F.col("p") + 0.5) / (toxic + 1)) - F.log((F.col("n") + 0.5) / (clean + 1))
    passing = (F.col("n") <= 0.02 * F.col("p")) & (weight >= 2.999)  # choose() has the last word
    table = {r.form: (r.p, r.n) for r in counted.where("form <> ''").where(passing | F.col("form").isin(*SEEDS)).collect()}
    chosen = choose(table, toxic, clean)
    wide = docs.sparkSession.sparkContext.broadcast(Lexicon(chosen))

    def occurrences(batches):
        for b in batches:
            found = [sorted(wide.value.entries(fold(t or ""))) for t in b.column(0).to_pylist()]
            yield pa.RecordBatch.from_arrays([pa.array(found, pa.list_(pa.string()))], names=["entries"])

    explained = [r.entries for r in train.where("toxic = 1").mapInArrow(lean(occurrences), "entries array<string>").collect()]  # at most max_labelled rows
    lexicon = Lexicon({s: 4.0 for s in SEEDS} | cover(chosen, explained, NEW_DOCUMENTS))
    own = {s: table[s] for s in SEEDS if s in table}
    lexicon.weights |= {s: float(max(0.5, np.log((p + 0.5) / (toxic + 1)) - np.log((n + 0.5) / (clean + 1)))) for s, (p, n) in own.items()}
    heavy = docs.sparkSession.sparkContext.broadcast(lexicon)

    def measure(batches):
        for b in batches:
            x = [heavy.value.features(t) for t in b.column(0).to_pylist()]
            yield batch_of({"a": ("double", [v[0] for v in x]), "b": ("double", [v[1] for v in x]), "y": ("int", b.column(1))})

    seen = train.mapInArrow(lean(measure), "a double, b double, y int").toArrow()  # at most max_labelled rows
    a, b, y = (seen.column(c).to_numpy() for c in ("a", "b", "y"))
    lexicon.factors = fit_logistic(np.column_stack([a, b]), (y > 0).astype(float))
    return lexicon


def score(docs: DataFrame, lexicon: Lexicon) -> DataFrame:
    """doc_id, held_out, score, predicted of every document."""
    shared = docs.sparkSession.sparkContext.broadcast(lexicon)

    def run(batches):
        free_words()
        for b in batches:
            s = shared.value.scores(b.column(1).to_pylist())
            yield batch_of({"doc_id": ("long", b.column(0)), "score": ("double", s), "predicted": ("int", (s >= THRESHOLD).astype(np.int32))})

    ship_package(docs.sparkSession)
    scored = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(lean(run), "doc_id long, score double, predicted int")
    return scored.select("doc_id", F.coalesce(_remainder() == 1, F.lit(False)).alias("held_out"), "score", "predicted")


def drop_toxic(docs: DataFrame, lexicon: Lexicon) -> DataFrame:
    """The documents that are not predicted toxic, all columns kept."""
    shared = docs.sparkSession.sparkContext.broadcast(lexicon)
    at = [c.lower() for c in docs.columns].index("text")

    def run(batches):
        free_words()
        for b in batches:
            s = shared.value.scores(b.column(at).cast(pa.string()).to_pylist())
            yield b.filter(pa.array(s < THRESHOLD))

    ship_package(docs.sparkSession)
    return docs.mapInArrow(lean(run), docs.schema)

"""Toxicity scores from gradient-boosted trees over dense text features.

Features of a whole text: densities and counts of lexicon words by kind, how many of
them stand within a few words of a second-person word, capitals, punctuation and
obfuscation rates. One lexicon is given; a second one, of words and word beginnings
that mark toxic rows in any language, is learned from the sample by likelihood ratio.
Trees are grown in numpy on binned features with logistic loss;
an isotonic (pool adjacent violators) fit on rows the trees have not seen turns their
margin into a probability. Both come from a bounded sample: for each label one row of
each of ``SAMPLE`` hash classes, weighted back to the label's share of all rows.

Defined cases: null texts count as empty and are scored like them; without labelled
rows of both kinds every score is 0; a doc_id labelled twice is toxic if any label is;
rows with a null doc_id or label are never learned from; an empty table gives an empty
result; other columns of the inputs are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bound_batches, materialize
from .langid import held_out
from .textarrays import as_bytes, slices

SAMPLE, SEED = 2048, 11
TREES, DEPTH, BINS, SHRINK, LEAST, RIDGE = 60, 3, 48, 0.2, 5.0, 1.0
NEAR_WORDS = 5
#: A learned entry: beginnings of so many bytes, least likelihood ratio and odds, most entries.
STEMS, LEAST_RATIO, LEAST_ODDS, LEARNED = (4, 5), 20.0, 8.0, 5000

LEXICON = {
    "insult": """idiot idiots stupid worthless scum pathetic trash clown clowns disgusting moron morons loser losers dumb dumbass fool
        imbecile cretin jerk creep freak garbage filth filthy vermin pig swine rat coward liar lunatic psycho retard ugly useless
        dimwit halfwit nitwit dunce simpleton scumbag lowlife brainless clueless despicable vile repulsive revolting sickening
        dummkopf idioten arschloch dreck abschaum trottel idiota estúpido basura imbécil asqueroso idiote débile ordure minable crétin""".split(),
    "profane": "damn damned crap bullshit shit shitty bastard bitch ass asshole fuck fucking fucker piss scheisse scheiße merde putain mierda cabrón puta".split(),
    "threat": "kill hurt destroy murder strangle punch hang burn beat töten tuer matar".split(),
    "person": "you your yours yourself yourselves u ur you're youre du dich dir dein deine ihr euch tu toi te vous votre tes tú ti usted vosotros".split(),
}
_KINDS = ("insult", "profane", "threat", "person")
_WORD_KIND = {w.lower().encode(): k for k, kind in reversed(list(enumerate(_KINDS))) for w in LEXICON[kind]}
_BAD = {w for w, k in _WORD_KIND.items() if k < 2}
_PUNCT = b"""!"#$%&()*+,-./:;<=>?@[\\]^_`{|}~"""
_TO_SPACE = bytes.maketrans(_PUNCT, b" " * len(_PUNCT))
_UNMASK = bytes.maketrans(b"013457@$!|*", b"oieastasiii")
_STRIP = b".,;:!?\"'()[]{}<>-"

FEATURES = (
    "log_words", "insults", "insult_density", "profane_density", "threat_density", "person_density", "near_person", "near_person_share",
    "bad_share_of_distinct", "capital_share", "shouted_share", "exclaims", "questions", "punctuation", "punctuation_runs", "digits", "obfuscated", "obfuscated_density", "stretched",
    "learned_words", "learned_density", "learned_stems", "learned_stem_density",
)


@dataclass(frozen=True)
class Learned:
    """Words, and beginnings of words by their length, that mark toxic rows."""

    words: frozenset[bytes] = frozenset()
    stems: tuple[frozenset[bytes], ...] = tuple(frozenset() for _ in STEMS)


def split_words(text: bytes) -> list[bytes]:
    return text.lower().translate(_TO_SPACE).split()


def features(text: bytes, learned: Learned = Learned()) -> list[float]:
    """The dense features of one text, in the order of FEATURES."""
    n = max(1, len(text))
    low = text.lower()
    words = low.translate(_TO_SPACE).split()
    distinct = set(words)
    named = distinct & learned.words
    begun = {w for w in distinct if any(w[:k] in stems for k, stems in zip(STEMS, learned.stems))} if any(learned.stems) else named
    many_named = sum(1 for w in words if w in named) if named else 0
    many_begun = sum(1 for w in words if w in begun) if begun else 0
    count = [0, 0, 0, 0]
    near = 0
    if hits := distinct & _WORD_KIND.keys():
        at: list[list[int]] = [[], [], [], []]
        for i, w in enumerate(words):
            if w in hits:
                at[_WORD_KIND[w]].append(i)
        count = [len(x) for x in at]
        if at[3] and (bad := at[0] + at[1] + at[2]):
            you = np.array(at[3])
            k = np.searchsorted(you, bad)
            gap = np.minimum(np.abs(you[np.minimum(k, len(you) - 1)] - bad), np.abs(you[np.maximum(k - 1, 0)] - bad))
            near = int((gap <= NEAR_WORDS).sum())
    masked = 0
    raw = low.split()
    for w in set(raw):
        if not w.isalpha() and w.isascii():
            w = w.strip(_STRIP)
            if w and not w.isalpha():
                plain = w.translate(_UNMASK)
                if plain != w and plain in _BAD or (b"." in w or b"-" in w or b"_" in w) and w.translate(None, b".-_") in _BAD:
                    masked += 1
    chars = np.bincount(np.frombuffer(text, np.uint8), minlength=256)
    capitals = int(chars[65:91].sum())
    letters = max(1, capitals + int(chars[97:123].sum()))
    shouted = sum(1 for w in text.split() if len(w) > 2 and w.isupper()) if capitals else 0
    bangs, asks = int(chars[33]), int(chars[63])
    runs = text.count(b"!!") + text.count(b"??") + text.count(b"!?") + text.count(b"?!") if bangs + asks > 1 else 0
    stretched = sum(1 for w in distinct if len(w) > 4 and w[-1] == w[-2] == w[-3])
    total = max(1, len(words))
    bad = count[0] + count[1]
    return [
        np.log1p(len(words)), bad, count[0] / total, count[1] / total, count[2] / total, count[3] / total, near, near / total,
        len(hits & _BAD) / max(1, len(distinct)), capitals / letters, shouted / max(1, len(raw)), bangs / n, asks / n, int(chars[list(_PUNCT)].sum()) / n, runs / total,
        int(chars[48:58].sum()) / n, masked, masked / total, stretched / total,
        len(named), many_named / total, len(begun), many_begun / total,
    ]


def matrix(texts: list[bytes], learned: Learned = Learned()) -> np.ndarray:
    return np.array([features(t, learned) for t in texts], np.float64).reshape(-1, len(FEATURES))


@dataclass
class Trees:
    """Complete trees of one depth: a split per inner node, a value per leaf."""

    columns: np.ndarray  # (trees, 2**depth - 1)
    cuts: np.ndarray  # (trees, 2**depth - 1); greater goes right
    leaves: np.ndarray  # (trees, 2**depth)
    base: float

    def margin(self, x: np.ndarray) -> np.ndarray:
        out, rows = np.full(len(x), self.base), np.arange(len(x))
        for columns, cuts, leaves in zip(self.columns, self.cuts, self.leaves):
            node = np.zeros(len(x), np.int64)
            while len(x) and node[0] < len(columns):
                node = 2 * node + 1 + (x[rows, columns[node]] > cuts[node])
            out += leaves[node - len(columns)]
        return out


def grow(x: np.ndarray, y: np.ndarray, weight: np.ndarray, trees: int = TREES, depth: int = DEPTH) -> Trees:
    """Boosting with second-order gains on histograms."""
    edges = [np.unique(np.quantile(c, np.linspace(0, 1, BINS + 1)[1:-1])) for c in x.T]
    edges = [np.unique(np.concatenate([e, np.unique(c[c > 0])[:: max(1, len(np.unique(c[c > 0])) // BINS)]])) for e, c in zip(edges, x.T)]  # rare features have few values above zero
    width = max(len(e) for e in edges) + 1
    binned = np.stack([np.searchsorted(e, c) for e, c in zip(edges, x.T)], axis=1)
    flat = binned + np.arange(x.shape[1]) * width
    share = np.clip((weight * y).sum() / weight.sum(), 1e-6, 1 - 1e-6)
    base = float(np.log(share / (1 - share)))
    margin = np.full(len(y), base)
    inner = 2**depth - 1
    all_columns, all_cuts, all_leaves = [], [], []
    for _ in range(trees):
        p = 1 / (1 + np.exp(-margin))
        g, h = weight * (y - p), weight * p * (1 - p)
        node = np.zeros(len(y), np.int64)
        columns, cuts = np.zeros(inner, np.int64), np.full(inner, np.inf)
        for k in range(inner):
            mine = np.flatnonzero(node == k)
            right = np.zeros(len(mine), bool)
            if len(mine) > 1:
                size = x.shape[1] * width
                index = flat[mine].ravel()
                gs = np.bincount(index, np.repeat(g[mine], x.shape[1]), size).reshape(-1, width).cumsum(axis=1)
                hs = np.bincount(index, np.repeat(h[mine], x.shape[1]), size).reshape(-1, width).cumsum(axis=1)
                many = np.bincount(index, minlength=size).reshape(-1, width).cumsum(axis=1)
                gt, ht = gs[0, -1], hs[0, -1]
                gain = gs**2 / (hs + RIDGE) + (gt - gs) ** 2 / (ht - hs + RIDGE) - gt**2 / (ht + RIDGE)
                gain[(many < LEAST) | (len(mine) - many < LEAST)] = 0
                c, b = np.unravel_index(int(gain.argmax()), gain.shape)
                if gain[c, b] > 1e-9:
                    columns[k], cuts[k] = c, edges[c][b]
                    right = binned[mine, c] > b
            node[mine] = 2 * k + 1 + right
        leaf = node - inner
        values = SHRINK * np.bincount(leaf, g, inner + 1) / (np.bincount(leaf, h, inner + 1) + RIDGE)
        margin += values[leaf]
        all_columns.append(columns)
        all_cuts.append(cuts)
        all_leaves.append(values)
    return Trees(np.array(all_columns), np.array(all_cuts), np.array(all_leaves), base)


def isotonic(margin: np.ndarray, y: np.ndarray, weight: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Margins and probabilities, both ascending, by pooling adjacent violators."""
    order = np.argsort(margin, kind="stable")
    blocks: list[list[float]] = []  # sum of weight * y, weight, sum of weight * margin
    for m, t, w in zip(margin[order], y[order], weight[order]):
        blocks.append([w * t, w, w * m])
        while len(blocks) > 1 and blocks[-2][0] * blocks[-1][1] >= blocks[-1][0] * blocks[-2][1]:
            last = blocks.pop()
            blocks[-1] = [a + b for a, b in zip(blocks[-1], last)]
    return np.array([b[2] / b[1] for b in blocks]), np.array([b[0] / b[1] for b in blocks])


@dataclass
class Model:
    learned: Learned
    trees: Trees
    margins: np.ndarray
    probabilities: np.ndarray

    def score(self, x: np.ndarray) -> np.ndarray:
        return np.clip(np.interp(self.trees.margin(x), self.margins, self.probabilities), 0, 1)


def _feature_batches(learned: Learned):
    def f(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            x = matrix(as_bytes(batch.column(1)), learned)
            rows = pa.FixedSizeListArray.from_arrays(pa.array(x.ravel()), len(FEATURES)).cast(pa.list_(pa.float64()))
            yield pa.RecordBatch.from_arrays([batch.column(0), rows], ["doc_id", "x"])

    return f


def _token_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(kind, token, toxic rows, other rows): kind 0 for words, else the length of a beginning."""
    for batch in slices(batches):
        count: dict[tuple[int, bytes], list[int]] = {}
        for toxic, text in zip(batch.column(0).to_pylist(), as_bytes(batch.column(1))):
            distinct = set(split_words(text))
            tokens = {(0, w) for w in distinct}
            for k in STEMS:
                tokens |= {(k, w[:k]) for w in distinct if len(w) >= k}
            for token in tokens:
                count.setdefault(token, [0, 0])[1 - toxic] += 1
        yield pa.RecordBatch.from_arrays(
            [pa.array([k for k, _ in count], pa.int32()), pa.array([w for _, w in count], pa.binary()),
             pa.array([c[0] for c in count.values()], pa.int64()), pa.array([c[1] for c in count.values()], pa.int64())], ["kind", "token", "toxic", "other"])


def learn_lexicon(sample: DataFrame) -> Learned:
    """sample: toxic, text. The entries with the largest likelihood ratio."""
    size = {r["toxic"]: r["n"] for r in sample.groupBy("toxic").agg(F.count("*").alias("n")).collect()}  # two rows
    a, b = float(size.get(1, 0)), float(size.get(0, 0))
    counts = sample.select("toxic", "text").mapInArrow(_token_batches, "kind int, token binary, toxic long, other long")
    counts = counts.groupBy("kind", "token").agg(F.sum("toxic").alias("t"), F.sum("other").alias("o")).filter("t >= 3")
    part = lambda n, e: f"CASE WHEN {n} > 0 THEN {n} * ln({n} / ({e})) ELSE 0 END"
    ratio = F.expr(f"2 * ({part('t', f'(t + o) * {a}D / {a + b}D')} + {part('o', f'(t + o) * {b}D / {a + b}D')})")
    odds = ((F.col("t") + 0.5) / (a + 1)) / ((F.col("o") + 0.5) / (b + 1))
    best = counts.filter((ratio >= LEAST_RATIO) & (odds >= LEAST_ODDS)).orderBy(ratio.desc(), "kind", "token").limit(LEARNED).collect()
    of = lambda kind: frozenset(bytes(r["token"]) for r in best if r["kind"] == kind)
    return Learned(of(0), tuple(of(k) for k in STEMS))


def fit(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> Model | None:
    """Learn from labelled rows outside the held-out fifth; three of four hash classes
    grow the trees, the fourth calibrates them."""
    bound_batches(docs.sparkSession)
    known = labels.filter(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id")))
    known = known.groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg((F.max("toxic") > 0).cast("int").alias("toxic"))
    present = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").isNotNull().alias("has")).filter("has").select("doc_id")
    classed = known.join(present, "doc_id", "left_semi").withColumns({"rank": F.xxhash64("doc_id", F.lit(SEED)), "class": F.pmod(F.xxhash64("doc_id"), F.lit(sample))})
    counts = {r["toxic"]: r["n"] for r in classed.groupBy("toxic").agg(F.count("*").alias("n")).collect()}  # two rows
    if len(counts) < 2:
        return None
    drawn = classed.groupBy("toxic", "class").agg(F.min_by("doc_id", "rank").alias("doc_id"))  # at most 2 * sample rows
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").filter(F.col("text").isNotNull()).join(F.broadcast(drawn), "doc_id")
    texts = texts.groupBy("doc_id", "toxic", "class").agg(F.min_by("text", F.xxhash64("text")).alias("text"))  # a doc_id may repeat
    texts = materialize(texts.select("doc_id", "toxic", "class", "text"), "labelled")
    learned = learn_lexicon(texts.filter(F.col("class") % 4 != 0))
    rows = texts.select("doc_id", "text").mapInArrow(_feature_batches(learned), "doc_id long, x array<double>").join(F.broadcast(drawn), "doc_id").collect()
    rows.sort(key=lambda r: (r["class"], r["toxic"], r["doc_id"], tuple(r["x"])))
    x, y = np.array([r["x"] for r in rows]), np.array([r["toxic"] for r in rows], float)
    share = {k: n / max(1, (y == k).sum()) for k, n in counts.items()}
    weight = np.where(y == 1, share[1], share[0])
    weight /= weight.mean()
    later = np.array([r["class"] % 4 == 0 for r in rows])
    if len(set(y[~later])) < 2 or not later.any():
        later[:] = False
    trees = grow(x[~later], y[~later], weight[~later])
    check = later if later.any() else ~later
    return Model(learned, trees, *isotonic(trees.margin(x[check]), y[check], weight[check]))


def score(docs: DataFrame, model: Model | None, keep: tuple[str, ...] = ()) -> DataFrame:
    """Per row: doc_id, held_out, score, predicted, and the columns ``keep`` as keep_<column>."""
    given = docs.select(F.col("doc_id").cast("long").alias("doc_id"), held_out(F.col("doc_id")).alias("held_out"), "text", *(F.col(c).alias(f"keep_{c}") for c in keep))

    def f(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            texts = as_bytes(batch.column(2))
            s = model.score(matrix(texts, model.learned)) if model and texts else np.zeros(len(texts))
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(1), pa.array(s, pa.float64()), pa.array((s >= 0.5).astype(np.int32)), *batch.columns[3:]],
                ["doc_id", "held_out", "score", "predicted", *batch.schema.names[3:]])

    types = {x.name: x.dataType.simpleString() for x in given.schema}
    extra = "".join(f", keep_{c} {types[f'keep_{c}']}" for c in keep)
    return given.mapInArrow(f, f"doc_id long, held_out boolean, score double, predicted int{extra}")


def toxicity(docs: DataFrame, labels: DataFrame) -> DataFrame:
    return score(docs, fit(docs, labels))

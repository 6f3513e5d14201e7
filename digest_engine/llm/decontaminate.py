"""Operator 6: find benchmark items in training texts with BM25 and block-max WAND, then verify.

The test items are the index: postings of each term by item, in blocks with their largest impact. Impacts are divided
by the item's score against itself, so a passage's score is the share of the item it covers and one threshold serves
all items. Every passage (WINDOW words, half overlapping) of every text is a query; all items at or over the threshold
are retrieved. Items longer than PIECE words are indexed in pieces, so that a passage can cover any of them. Windows
whose rarer terms leave every item below the threshold, even if the frequent terms gave all they can, are passed over
in bulk; the others run document-at-a-time WAND with block maxima. Found items are verified around the passage: word
GRAM-grams must cover enough of the question and of the answer (the last line of an item of several lines). Of items of
fewer than MIN_WORDS words all must be covered, and those of fewer than GRAM words must be a line of the text.

The index is broadcast in groups of items of at most INDEX_BYTES of text each, one pass over the texts a group, so its
size is bounded whatever the number of items.

Defined cases: null or empty texts and items match nothing; repeated items and rows are reported each once per doc_id and item_id; an empty
table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import math
from collections import Counter, defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from digest_engine.llm.common import released, text_slices

#: THRESHOLD retrieves what OVERLAP accepts: half of an item may hold less than half of its score, its words being common.
WINDOW, PIECE, BLOCK, GRAM, MIN_WORDS = 64, 48, 8, 5, 8
THRESHOLD, OVERLAP = 0.3, 0.5
INDEX_BYTES = 16 << 20
#: The part of the threshold that frequent terms may give without being added up; it affects only the cost.
SPARE = 0.02
#: Scores of windows and pieces that are added up at once, and as many postings that add to them; one window's are never parted.
CELLS = 1 << 20
#: Bytes of text that are searched at once; a longer text alone.
SLICE_BYTES = 512 << 10
K1, B = 1.2, 0.75
#: ASCII letters in lower case; ASCII punctuation and control characters as spaces; other bytes unchanged.
_FOLD = bytes(c + 32 if 65 <= c <= 90 else c if c >= 128 or 97 <= c <= 122 or 48 <= c <= 57 else 32 for c in range(256))


def terms_of(text: str) -> list[bytes]:
    return text.encode("utf-8", "replace").translate(_FOLD).split()


class Index:
    """Items (id, text) as postings with impacts and block maxima."""

    def __init__(self, items: list[tuple[int, str]], block: int = BLOCK):
        self.ids, self.words, self.parts = [], [], []
        self.lines: dict[tuple, list[int]] = defaultdict(list)
        for item, text in sorted((i, t or "") for i, t in items if i is not None):
            words = terms_of(text)
            if 0 < len(words) < GRAM:
                self.lines[tuple(words)].append(item)
            elif words:
                lines = [x for x in map(terms_of, text.split("\n")) if x]
                answer = len(lines[-1]) if len(lines) > 1 and len(lines[-1]) >= GRAM and len(words) - len(lines[-1]) >= GRAM else 0
                self.ids.append(item)
                self.words.append(words)
                self.parts.append(answer)
        # what is indexed: pieces of items, and the item of each
        self.item_of, pieces = [], []
        for i, words in enumerate(self.words):
            k = -(-len(words) // PIECE)
            for j in range(k):
                self.item_of.append(i)
                pieces.append(words[j * len(words) // k : (j + 1) * len(words) // k])
        n = len(pieces)
        df = Counter(w for words in pieces for w in set(words))
        mean = sum(map(len, pieces)) / max(1, n)
        self.term = {w: k for k, w in enumerate(sorted(df))}
        found = defaultdict(list)
        for i, words in enumerate(pieces):
            tf = Counter(words)
            idf = {w: math.log1p((n - df[w] + 0.5) / (df[w] + 0.5)) for w in tf}
            part = {w: idf[w] * f * (K1 + 1) / (f + K1 * (1 - B + B * len(words) / mean)) for w, f in tf.items()}
            own = sum(part.values())
            for w, x in part.items():
                found[self.term[w]].append((i, x / own))
        self.items = [[i for i, _ in found[t]] for t in range(len(df))]
        self.impacts = [[x for _, x in found[t]] for t in range(len(df))]
        self.block = block
        self.maxima = [[max(x[a : a + block]) for a in range(0, len(x), block)] for x in self.impacts]
        self.bound = np.array([max(x) for x in self.impacts] or [0.0])
        self.grams = [self._grams(w) for w in self.words]
        self.n = n
        self.size = np.array([len(x) for x in self.items], dtype=np.int64)
        self.start = np.cumsum(self.size) - self.size
        self.flat_items = np.array([i for x in self.items for i in x], dtype=np.int64)
        self.flat_impacts = np.array([i for x in self.impacts for i in x])

    @staticmethod
    def _grams(words: list[bytes]) -> dict[tuple, list[int]]:
        out: dict[tuple, list[int]] = defaultdict(list)
        for k in range(len(words) - GRAM + 1):
            out[tuple(words[k : k + GRAM])].append(k)
        return out

    def frequent(self, spare: float) -> np.ndarray:
        """Which terms to leave out of the bulk bound: those of most items, while all of them together give any one item less than spare."""
        got = np.zeros(self.n)
        out = np.zeros(len(self.term), dtype=bool)
        for t in sorted(range(len(self.term)), key=lambda t: (-len(self.items[t]), t)):
            new = got.copy()
            new[self.items[t]] += self.impacts[t]
            if new.max(initial=0.0) >= spare:
                break
            got, out[t] = new, True
        return out

    def retrieve(self, terms: list[int], threshold: float) -> list[tuple[int, float]]:
        """All (piece number, score) at or over the threshold, for a set of terms."""
        least = threshold - 1e-9
        lists = [[0, t, len(self.items[t])] for t in terms]
        out = []
        while True:
            lists = [x for x in lists if x[0] < x[2]]
            lists.sort(key=lambda x: self.items[x[1]][x[0]])
            upto = 0.0
            pivot = -1
            for k, (_, t, _) in enumerate(lists):
                upto += self.bound[t]
                if upto >= least:
                    pivot = k
                    break
            if pivot < 0:
                return out
            target = self.items[lists[pivot][1]][lists[pivot][0]]
            while pivot + 1 < len(lists) and self.items[lists[pivot + 1][1]][lists[pivot + 1][0]] == target:
                pivot += 1
            # block maxima at the pivot: move each list to the block that could hold it
            best, ends = 0.0, []
            for at, t, n in lists[: pivot + 1]:
                b = at // self.block
                while (b + 1) * self.block < n and self.items[t][(b + 1) * self.block - 1] < target:
                    b += 1
                last = min((b + 1) * self.block, n) - 1
                if self.items[t][last] >= target:
                    best += self.maxima[t][b]
                    ends.append(self.items[t][last] + 1)
            if best < least:
                after = min([*ends, *(self.items[t][at] for at, t, _ in lists[pivot + 1 : pivot + 2])], default=target + 1)
                goal = max(after, target + 1)
            elif self.items[lists[0][1]][lists[0][0]] == target:
                score = sum(self.impacts[t][at] for at, t, _ in lists[: pivot + 1])
                if score >= least:
                    out.append((target, score))
                goal = target + 1
            else:
                goal = target
            for x in lists[: pivot + 1]:
                items, at, n = self.items[x[1]], x[0], x[2]
                while at < n and items[at] < goal:
                    at += 1
                x[0] = at

    def overlap(self, item: int, words: list[bytes]) -> tuple[float, float]:
        """The shares of an item's question and answer words that common word n-grams cover."""
        covered = np.zeros(len(self.words[item]), dtype=bool)
        grams = self.grams[item]
        for k in range(len(words) - GRAM + 1):
            for at in grams.get(tuple(words[k : k + GRAM]), ()):
                covered[at : at + GRAM] = True
        cut = len(covered) - self.parts[item]
        return float(covered[:cut].mean()), float(covered[cut:].mean()) if self.parts[item] else 1.0


def promising(index: Index, ids: np.ndarray, doc: np.ndarray, at: np.ndarray, counts: np.ndarray, window: int, threshold: float, frequent: np.ndarray) -> np.ndarray:
    """Numbers of the windows that may reach the threshold. For each window and piece the impacts of the rarer terms
    are added up; the frequent ones together give any piece less than SPARE of the threshold. ids: term numbers of the
    words that have one, doc and at: where they stand, counts: windows of each document (half overlapping)."""
    step = window // 2
    rare = ~frequent[ids]
    kinds = len(index.term)
    halves = counts + (counts > 0)
    begin, first = np.cumsum(halves) - halves, np.cumsum(counts) - counts
    # each term once a half; a window is two halves, less the terms that both hold
    pairs = np.unique((begin[doc[rare]] + at[rare] // step) * kinds + ids[rare])
    where, term = pairs // kinds, pairs % kinds
    after = np.minimum(np.searchsorted(pairs, pairs + kinds), max(0, len(pairs) - 1))
    twice = pairs[after] == pairs + kinds

    def dense(chosen: np.ndarray, a: int, n: int) -> np.ndarray:
        size = index.size[term[chosen]]
        take = np.repeat(index.start[term[chosen]] - (np.cumsum(size) - size), size) + np.arange(size.sum())
        cells = np.repeat(where[chosen] - a, size) * index.n + index.flat_items[take]
        return np.bincount(cells, weights=index.flat_impacts[take], minlength=n * index.n).reshape(n, index.n)

    out, a, total = [], 0, int(halves.sum())
    before = np.concatenate(([0], np.cumsum(index.size[term])))[np.searchsorted(where, np.arange(total + 1))]  # postings of the halves before each
    while a < total - 1:
        full = int(np.searchsorted(before, before[a] + CELLS, side="right")) - 2 - a
        n = max(1, min(CELLS // index.n, full, total - 1 - a))
        chosen = np.arange(*np.searchsorted(where, [a, a + n + 1]))
        each = dense(chosen, a, n + 1)
        score = each[:-1] + each[1:]
        chosen = chosen[twice[chosen] & (where[chosen] < a + n)]
        if len(chosen):
            score -= dense(chosen, a, n)
        out.append(a + np.flatnonzero(score.max(axis=1) >= threshold * (1 - SPARE) - 1e-9))
        a += n
    half = np.concatenate(out) if out else np.zeros(0, np.int64)
    of = np.searchsorted(np.cumsum(halves), half, side="right")
    real = half - begin[of] < counts[of]
    return (half - begin[of] + first[of])[real]


def search(index: Index, texts: list[str], window: int = WINDOW, threshold: float = THRESHOLD, overlap: float = OVERLAP) -> Iterator[tuple[int, int, float, float, float]]:
    """(text number, item id, score, question and answer overlap) of verified items, once for each text and item."""
    if index.lines:
        for number, text in enumerate(texts):
            lines = {tuple(terms_of(x)) for x in text.split("\n")}
            yield from sorted((number, item, 1.0, 1.0, 1.0) for x in lines for item in index.lines.get(x, ()))
    if not index.n:
        return
    frequent = index.frequent(threshold * SPARE)
    step = window // 2
    get = index.term.get
    words = [terms_of(t) for t in texts]
    lengths = np.array([len(w) for w in words], dtype=np.int64)
    counts = np.where(lengths > 0, np.maximum(1, -(-(lengths - window + step) // step)), 0)
    ids = np.array([get(x, -1) for w in words for x in w], dtype=np.int64)
    known = np.flatnonzero(ids >= 0)
    if not len(known):
        return
    doc = np.repeat(np.arange(len(words)), lengths)[known]
    at = known - (np.cumsum(lengths) - lengths)[doc]
    upto = np.concatenate(([0], np.cumsum(counts)))
    found: dict[tuple[int, int], tuple[float, float, float]] = {}
    for w in promising(index, ids[known], doc, at, counts, window, threshold, frequent).tolist():
        number = int(np.searchsorted(upto, w, side="right")) - 1
        a = (w - int(upto[number])) * step
        terms = sorted({t for t in map(get, words[number][a : a + window]) if t is not None})
        for piece, score in index.retrieve(terms, threshold):
            item = index.item_of[piece]
            if (number, item) in found and found[number, item][0] >= score:
                continue
            n = len(index.words[item])
            question, answer = index.overlap(item, words[number][max(0, a - n) : a + window + n])
            least = overlap if n >= MIN_WORDS else 1.0
            if question >= least and answer >= least:
                found[number, item] = (score, question, answer)
    for (number, item), scores in sorted(found.items()):
        yield number, index.ids[item], *scores


MATCHES = "doc_id long, item_id long, score double, question_overlap double, answer_overlap double"


def contaminated(docs: DataFrame, items: DataFrame, window: int = WINDOW, threshold: float = THRESHOLD, overlap: float = OVERLAP) -> DataFrame:
    """doc_id, item_id, score and overlaps of every verified pair."""
    spark = docs.sparkSession
    items = items.select(F.col("item_id").cast("long").alias("item_id"), F.col("text").cast("string").alias("text")).where("item_id IS NOT NULL AND text IS NOT NULL")
    groups = max(1, -(-(items.agg(F.sum(F.octet_length("text"))).first()[0] or 0) // INDEX_BYTES))
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    out = None
    for g in range(groups):
        index = spark.sparkContext.broadcast(Index([(r[0], r[1]) for r in items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(groups)) == g).collect()]))

        def run(batches: Iterator[pa.RecordBatch], index=index) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for a, b in text_slices(batch.column(1), SLICE_BYTES):
                    part = batch.slice(a, b - a)
                    ids = part.column(0).to_pylist()
                    rows = list(search(index.value, [t or "" for t in part.column(1).to_pylist()], window, threshold, overlap))
                    if rows:
                        number, item, *scores = zip(*rows, strict=True)
                        yield pa.RecordBatch.from_arrays([pa.array([ids[k] for k in number], pa.int64()), pa.array(item, pa.int64()), *(pa.array(x, pa.float64()) for x in scores)], names=["doc_id", "item_id", "score", "question_overlap", "answer_overlap"])

        found = texts.mapInArrow(released(run), MATCHES)
        out = found if out is None else out.unionByName(found)
    return out.groupBy("doc_id", "item_id").agg(F.max(F.struct("score", "question_overlap", "answer_overlap")).alias("m")).select("doc_id", "item_id", "m.*")


def without_contaminated(docs: DataFrame, items: DataFrame, **how) -> DataFrame:
    """The documents in which no item was found; rows with a null doc_id stay."""
    return docs.join(contaminated(docs, items, **how).select("doc_id").distinct(), "doc_id", "left_anti").select(*docs.columns)

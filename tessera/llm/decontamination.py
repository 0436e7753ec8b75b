"""Benchmark decontamination: n-gram and rare word seeds join passages to test items, alignment scores them.

The test items are the stated query set: a block of them at a time, of bounded size, is broadcast against all documents.
Every pair of neighbouring words of an item is a seed, and so are its rarest words, which a copy without any such pair
can't all have lost. What words, pairs and triples a passage shares with an item bounds the score of any alignment; the
passages whose bound reaches the threshold are aligned with the item by Smith-Waterman. No copy that scores is skipped,
whatever words were changed, dropped or added in it.
"""

from __future__ import annotations

import math
import re
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tessera.llm.common import text_chunks

GRAM = 3
MATCH, OTHER, GAP = 2, -1, -1
#: Share of the score of a full copy from which a document counts as contaminated.
THRESHOLD = 0.5
#: Characters of the items in a block, about, and so more than it has words in any script.
BLOCK_CHARS = 2_500_000
WORD = re.compile(r"\w+")


def words_of(text: str | None) -> list[str]:
    return WORD.findall((text or "").lower())


def align(item: np.ndarray, region: np.ndarray) -> tuple[int, int, int]:
    """Best local score, and where in the region that alignment starts and ends (end exclusive)."""
    n = len(region)
    steps = np.arange(n + 1)
    row, begin = np.zeros(n + 1, np.int64), steps.copy()
    best = (0, 0, 0)
    for w in item:
        diagonal = row[:-1] + np.where(region == w, MATCH, OTHER)
        up = row[1:] + GAP
        take = diagonal >= up
        new, start = np.concatenate([[0], np.where(take, diagonal, up)]), np.concatenate([[0], np.where(take, begin[:-1], begin[1:])])
        fresh = new <= 0
        new, start = np.where(fresh, 0, new), np.where(fresh, steps, start)
        # A gap in the item: the best cell to the left, less one step for each word between.
        lifted = new - GAP * steps
        top = np.maximum.accumulate(lifted)
        source = np.maximum.accumulate(np.where(lifted == top, steps, 0))
        row, begin = top + GAP * steps, start[source]
        j = int(row.argmax())
        if row[j] > best[0]:
            best = (int(row[j]), int(begin[j]), j)
    return best


def spans(starts: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """start, start + 1 ... of each span, one after the other."""
    return np.repeat(starts - np.concatenate([[0], np.cumsum(counts)[:-1]]).astype(np.int64), counts) + np.arange(counts.sum())


class Items:
    """Index of a block of test items: vocabulary, n-grams, seeds.

    Matched words in a row form runs, and at least one error lies between two runs. So a run of r words adds 2r - 1 at most
    to a score, of which one is given back at the end: 1 for a word alone, 3 for two, and less than 2r for more. The number
    of words of the item that a passage holds, half of those in shared pairs, half of those in shared triples, and 1, is
    therefore never less than the score. Items of at most GRAM words count only as a whole: half of them is a word or two.
    """

    def __init__(self, items: list[tuple[int | str, str | None]], least: float = THRESHOLD):
        by_words: dict[tuple[str, ...], list[int]] = defaultdict(list)
        for i, text in items:
            if w := tuple(words_of(text)):
                by_words[w].append(i)
        self.least = least
        self.ids = [sorted(set(i)) for i in by_words.values()]
        self.vocabulary: dict[str, int] = {}
        self.words = [np.array([self.vocabulary.setdefault(x, len(self.vocabulary) + 1) for x in w], np.int64) for w in by_words]
        self.base = len(self.vocabulary) + 1
        if self.base**GRAM >= 1 << 62:
            raise ValueError("too many words in a block of items")
        self.sizes = np.array([len(w) for w in self.words], np.int64)
        self.offset = np.concatenate([[0], np.cumsum(self.sizes)])
        self.needed = MATCH * least * self.sizes - 1e-9
        # N-grams by number; the number of all of them stands for none, as at an item's end.
        self.index, self.flat = {}, {1: np.concatenate([*self.words, np.zeros(0, np.int64)])}
        for n in range(2, GRAM + 1):
            keys = np.concatenate([*(np.concatenate([self.keys(w, n), np.full(min(n - 1, len(w)), -1)]) for w in self.words), np.zeros(0, np.int64)]).astype(np.int64)
            self.index[n] = np.unique(keys[keys >= 0])
            self.flat[n] = self.numbered(keys, n)
        owner = np.repeat(np.arange(len(self.words)), self.sizes)
        pairs = self.flat[2] < len(self.index[2])
        self.pairs = self.postings(self.flat[2][pairs], owner[pairs], len(self.index[2]))
        # Without any pair a score is 1 more than the words held at most, so one of so many rarest words must be there.
        frequency = np.bincount(self.flat[1], minlength=self.base)
        rare = []
        for w, needed in zip(self.words, self.needed, strict=True):
            n = min(len(w), max(1, len(w) - math.ceil(needed - 1) + 1))
            rare.append(w[np.argsort(frequency[w], kind="stable")[:n]])
        self.rare = self.postings(np.concatenate([*rare, np.zeros(0, np.int64)]), np.repeat(np.arange(len(rare)), [len(r) for r in rare]), self.base)

    @staticmethod
    def postings(key: np.ndarray, owner: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
        """Where each key's items start, and the items."""
        both = np.unique(np.stack([key, owner], 1), axis=0) if len(key) else np.zeros((0, 2), np.int64)
        return np.searchsorted(both[:, 0], np.arange(size + 1)), both[:, 1]

    def keys(self, ids: np.ndarray, n: int) -> np.ndarray:
        """A number for each n-gram; those with a word that no item has come out as -1."""
        if len(ids) < n:
            return np.zeros(0, np.int64)
        at = len(ids) - n + 1
        key, known = np.zeros(at, np.int64), np.ones(at, bool)
        for k in range(n):
            key = key * self.base + ids[k : k + at]
            known &= ids[k : k + at] > 0
        return np.where(known, key, -1)

    def numbered(self, keys: np.ndarray, n: int) -> np.ndarray:
        index = self.index[n]
        if not len(index):
            return np.zeros(len(keys), np.int64)
        at = np.minimum(np.searchsorted(index, keys), len(index) - 1)
        return np.where(index[at] == keys, at, len(index))

    def seeded(self, found: dict[int, np.ndarray]) -> np.ndarray:
        """Items of which a pair or one of the rarest words is among the n-grams of a text."""
        parts = []
        for n, (starts, items) in ((1, self.rare), (2, self.pairs)):
            seeds = np.unique(found[n])
            seeds = seeds[(seeds > 0) if n == 1 else (seeds < len(self.index[2]))]
            counts = starts[seeds + 1] - starts[seeds]
            parts.append(items[spans(starts[seeds], counts)])
        return np.unique(np.concatenate(parts))

    def reachable(self, found: dict[int, np.ndarray], items: np.ndarray) -> np.ndarray:
        """Those of the items that an alignment with a passage of these n-grams can bring to the threshold."""
        if not len(items):
            return items
        sizes = self.sizes[items]
        at = spans(self.offset[items], sizes)
        held = {}
        for n in range(1, GRAM + 1):
            there = np.zeros(self.base if n == 1 else len(self.index[n]) + 1, bool)
            there[found[n]] = True
            there[0 if n == 1 else -1] = False
            begins = there[self.flat[n][at]]
            cover = begins.copy()
            for k in range(1, n):
                cover[k:] |= begins[:-k]
            held[n] = np.add.reduceat(cover.astype(np.int64), np.concatenate([[0], np.cumsum(sizes)[:-1]]))
        bound = held[1] + sum(held[n] for n in range(2, GRAM + 1)) / 2 + 1
        ok = bound >= self.needed[items]
        for n in range(1, GRAM + 1):
            ok &= (sizes != n) | (held[n] == n)
        return items[ok]

    def matches(self, text: str | None) -> list[tuple[int | str, float, int, int, int]]:
        """(item, score, first word, end word, places of shared triples) of each item whose best alignment reaches ``least``."""
        get = self.vocabulary.get
        ids = np.array([get(w, 0) for w in words_of(text)], np.int64)
        found = {1: ids} | {n: self.numbered(self.keys(ids, n), n) for n in range(2, GRAM + 1)}
        items = self.reachable(found, self.seeded(found))
        best: dict[int, tuple[int, int, int]] = {}
        # An alignment that scores spans a bounded number of words; windows of twice as many at each such step hold it.
        spread = np.ceil((1 + 2 * (1 - self.least)) * 2.0 ** np.ceil(np.log2(self.sizes[items]))).astype(np.int64)
        for region in np.unique(spread):
            group = items[spread == region]
            for low in range(0, max(1, len(ids) - region), int(region)):
                high = low + 2 * int(region)
                inside = group if len(ids) <= high - low else self.reachable({n: f[low : high - n + 1] for n, f in found.items()}, group)
                for k in inside.tolist():
                    score, begin, end = align(self.words[k], ids[low:high])
                    if score > best.get(k, (0, 0, 0))[0]:
                        best[k] = (score, low + begin, low + end)
        out = []
        for k, (score, begin, end) in best.items():
            if score >= self.needed[k]:
                n = min(GRAM, len(self.words[k]))
                own = np.unique(self.flat[n][self.offset[k] : self.offset[k + 1] - n + 1])
                out += [(i, score / (MATCH * len(self.words[k])), begin, end, int(np.isin(found[n], own).sum())) for i in self.ids[k]]
        return sorted(out)


def distinct_items(benchmark: DataFrame) -> DataFrame:
    """(name, text) of the texts of items, each once; the name is a digest of the text."""
    text = F.coalesce("text", F.lit(""))
    return benchmark.select(F.sha2(text.cast("binary"), 256).alias("name"), text.alias("text")).dropDuplicates(["name"])


def item_blocks(benchmark: DataFrame, block_chars: int = BLOCK_CHARS) -> Iterator[list[tuple[str, str]]]:
    """Distinct texts of items with their names, in blocks that a driver and a worker can hold; each is read by itself.

    An item of more characters than a block is a block's only large one.
    """
    items = distinct_items(benchmark)
    total = items.agg(F.sum(F.length("text"))).first()[0] or 0
    blocks = max(1, -(-total // block_chars))
    place = F.pmod(F.conv(F.substring("name", 1, 15), 16, 10).cast("long"), F.lit(blocks))
    for k in range(blocks):
        yield [(r.name, r.text) for r in items.filter(place == k).orderBy("name").collect()]


def indexed_blocks(benchmark: DataFrame, least: float) -> Iterator[Items]:
    for block in item_blocks(benchmark):
        items = Items(block, least)
        if items.words:
            yield items


def contaminated(docs: DataFrame, benchmark: DataFrame, least: float = THRESHOLD) -> DataFrame:
    """doc_id, item_id, score (1: the whole item word for word), first_word, end_word, n_seeds of every contaminated row and item.

    Words are runs of letters, digits and underscores in lower case. Null and empty texts and items match nothing; repeated
    rows and items give rows of their own; other columns aren't read.
    """
    kind = docs.schema["doc_id"].dataType.simpleString()
    schema = f"doc_id {kind}, name string, score double, first_word bigint, end_word bigint, n_seeds bigint"
    out = docs.sparkSession.createDataFrame([], schema)
    for items in indexed_blocks(benchmark, least):
        held = docs.sparkSession.sparkContext.broadcast(items)

        def find(batches, held=held):
            for batch in text_chunks(batches):
                ids = batch.column("doc_id").to_pylist()
                rows = [(i, *m) for i, t in zip(ids, batch.column("text").to_pylist(), strict=True) for m in held.value.matches(t)]
                if rows:
                    columns = list(zip(*rows, strict=True))
                    kinds = [batch.column("doc_id").type, pa.string(), pa.float64(), pa.int64(), pa.int64(), pa.int64()]
                    yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], names=["doc_id", "name", "score", "first_word", "end_word", "n_seeds"])

        out = out.unionAll(docs.select("doc_id", "text").mapInArrow(find, schema))
    names = benchmark.select("item_id", F.sha2(F.coalesce("text", F.lit("")).cast("binary"), 256).alias("name"))
    return out.join(names, "name").select("doc_id", "item_id", "score", "first_word", "end_word", "n_seeds")


def without_contaminated(docs: DataFrame, benchmark: DataFrame, least: float = THRESHOLD) -> DataFrame:
    """The rows of ``docs``, all columns, that match no item."""
    for items in indexed_blocks(benchmark, least):
        held = docs.sparkSession.sparkContext.broadcast(items)

        def keep(batches, held=held):
            for batch in text_chunks(batches):
                mask = pa.array([not held.value.matches(t) for t in batch.column("text").to_pylist()], pa.bool_())
                yield batch.filter(mask)

        docs = docs.mapInArrow(keep, docs.schema)
    return docs

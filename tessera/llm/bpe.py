"""Byte-level BPE by tree concatenation.

A long text is cut into pieces, which tasks of their own encode, and a piece is halved until its parts are short. Two
neighbours, of any size, are joined by encoding a window around the seam anew. The window grows until both of its ends are
places where every split of the text must fall, so that the tokens outside agree exactly with those of the whole. Where a
run of one character class is longer than any window (text without a split), tokens on both sides of the seam are merged anew
instead, until the pairs at both ends of the new tokens are pairs that the merge table would produce; a token sequence in
which that holds for all neighbours is the encoding of its bytes.
"""

from __future__ import annotations

import bisect
import functools
import hashlib
import heapq
import json
import unicodedata
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import tiktoken
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tessera.llm.common import text_chunks

#: How byte-level tokenizers split text before merging.
SPLIT_PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
LEAF_CHARS = 4096
#: Characters of a piece that a task encodes; longer texts are spread over tasks.
PIECE_CHARS = 1 << 20
#: Parts among which rows of one long text are dealt when its tokens come back to them.
SALTS = 16
FIRST_WINDOW = 64
#: From this window on, a run of one class is joined by its tokens.
RUN_WINDOW = 512


def byte_alphabet() -> dict[str, int]:
    """The printable character that stands for each byte in a byte-level vocabulary file."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in plain]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


@functools.lru_cache(65536)
def char_class(c: str) -> str:
    """L, N, S or O as the split pattern sees the character; '?' if Unicode versions or libraries may differ on it."""
    if "\x1c" <= c <= "\x1f" or c in "\x85᠎":
        return "?"
    kinds = {unicodedata.category(c), unicodedata.ucd_3_2_0.category(c)}
    if "Cn" in kinds:
        return "?"
    found = {"S" if k[0] == "Z" or c.isspace() else k[0] if k[0] in "LN" else "O" for k in kinds}
    return found.pop() if len(found) == 1 else "?"


class TreeBpe:
    """Encoder and decoder of one byte-level tokenizer file, given as its JSON text."""

    def __init__(self, spec: str, leaf_chars: int = LEAF_CHARS):
        spec = json.loads(spec)
        if spec["model"]["type"] != "BPE" or (spec.get("pre_tokenizer") or {}).get("type") != "ByteLevel" or spec.get("normalizer"):
            raise ValueError("not a plain byte-level BPE tokenizer")
        if spec["pre_tokenizer"].get("add_prefix_space") or spec["model"].get("ignore_merges"):
            raise ValueError("prefix spaces and ignored merges aren't supported")
        added = spec.get("added_tokens") or []
        if any(t[k] for t in added for k in ("single_word", "lstrip", "rstrip", "normalized")):
            raise ValueError("added tokens with rules of their own aren't supported")
        alphabet = byte_alphabet()
        self.special = {t["content"]: t["id"] for t in added}
        ranks = {bytes(alphabet[c] for c in word): i for word, i in spec["model"]["vocab"].items() if word not in self.special}
        self.ranks = ranks
        self.core = tiktoken.Encoding("byte level", pat_str=SPLIT_PATTERN, mergeable_ranks=ranks, special_tokens=self.special)
        self.pieces: list[bytes] = [b""] * (1 + max([*ranks.values(), *self.special.values()]))
        for piece, i in [*ranks.items(), *((k.encode(), v) for k, v in self.special.items())]:
            self.pieces[i] = piece
        self.leaf_chars = max(8, leaf_chars)
        self.longest_special = max(map(len, self.special), default=0)
        self.held: list[tuple[int, int]] = []

    def leaf(self, text: str) -> np.ndarray:
        if any(s in text for s in self.special):
            return np.array(self.core.encode(text, allowed_special="all"), np.int32)
        return np.array(self.core.encode_ordinary(text), np.int32)

    def encode(self, text: str | None) -> np.ndarray:
        """Ids of the whole text; none for a null or empty one."""
        text = text or ""
        if len(text) <= self.leaf_chars:
            return self.leaf(text) if text else np.zeros(0, np.int32)
        self.hold(text)
        return self.tree(text, 0, len(text))

    def hold(self, text: str) -> None:
        """Remember where special tokens stand, which no seam may cut."""
        self.held = sorted((i, i + len(s)) for s in self.special for i in occurrences(text, s))

    def tree(self, text: str, lo: int, hi: int) -> np.ndarray:
        if hi - lo <= self.leaf_chars:
            return self.leaf(text[lo:hi])
        mid = (lo + hi) // 2
        return self.join(text, self.tree(text, lo, mid), self.tree(text, mid, hi), lo, mid, hi)

    def joined(self, texts: list[str], ids: list[np.ndarray]) -> np.ndarray:
        """Ids of consecutive pieces as one text: neighbours are joined in rounds, so that a token is copied once a round."""
        text = "".join(texts)
        self.hold(text)
        ends = np.cumsum([0] + [len(t) for t in texts]).tolist()
        parts = [(lo, hi, i) for lo, hi, i in zip(ends[:-1], ends[1:], ids, strict=True)]
        while len(parts) > 1:
            pairs = [(a[0], b[1], self.join(text, a[2], b[2], a[0], a[1], b[1])) for a, b in zip(parts[::2], parts[1::2], strict=False)]
            parts = pairs + parts[len(pairs) * 2 :]
        return parts[0][2]

    def certain(self, text: str, p: int) -> bool:
        """Whether every scan of the text that has begun before p starts a new piece at p."""
        at = bisect.bisect_left(self.held, (p - self.longest_special,))
        while at < len(self.held) and self.held[at][0] < p:
            if p < self.held[at][1]:
                return False
            at += 1
        before, after = char_class(text[p - 1]), char_class(text[p])
        return before != after and "?" not in before + after and before != "S" and not (after == "L" and text[p - 1] == "'")

    def join(self, text: str, left: np.ndarray, right: np.ndarray, lo: int, mid: int, hi: int) -> np.ndarray:
        width, tried_run = FIRST_WINDOW, False
        while True:
            a = lo if mid - width <= lo else next((p for p in range(mid - width, mid) if self.certain(text, p)), None)
            b = hi if mid + width >= hi else next((p for p in range(mid + width, mid, -1) if self.certain(text, p)), None)
            if a is not None and b is not None:
                before, after = len(text[a:mid].encode()), len(text[mid:b].encode())
                i = self.cut(left[max(0, len(left) - before) :][::-1].tolist(), before)
                j = self.cut(right[:after].tolist(), after)
                if i is not None and j is not None:
                    return np.concatenate([left[: len(left) - i], self.leaf(text[a:b]), right[j:]])
            if width >= RUN_WINDOW and not tried_run:
                tried_run = True
                if (found := self.join_run(text, left, right, lo, mid, hi)) is not None:
                    return found
            if mid - width <= lo and mid + width >= hi:
                return self.leaf(text[lo:hi])
            width *= 2

    def cut(self, ids, n_bytes: int) -> int | None:
        """How many of the ids make up exactly so many bytes."""
        count = 0
        for i in ids:
            if n_bytes <= 0:
                break
            n_bytes -= len(self.pieces[i])
            count += 1
        return None if n_bytes else count

    def join_run(self, text: str, left: np.ndarray, right: np.ndarray, lo: int, mid: int, hi: int) -> np.ndarray | None:
        """The join inside a long run of one class, or None if there isn't one here or it doesn't agree."""
        if mid - RUN_WINDOW < lo or mid + RUN_WINDOW > hi:
            return None
        classes = set(map(char_class, text[mid - RUN_WINDOW : mid + RUN_WINDOW]))
        if len(classes) > 1 or classes == {"?"}:
            return None
        room = [len(text[mid - RUN_WINDOW + 8 : mid].encode()), len(text[mid : mid + RUN_WINDOW - 8].encode())]
        k = 1
        while True:
            if len(left) <= k or len(right) <= k:
                return None
            near, far = left[len(left) - k - 1 :].tolist(), right[: k + 1].tolist()
            sides = b"".join(self.pieces[i] for i in near), b"".join(self.pieces[i] for i in far)
            if len(sides[0]) > room[0] or len(sides[1]) > room[1]:
                return None
            new = self.merged(b"".join(self.pieces[i] for i in [*near[1:], *far[:k]]))
            if self.pair(near[0], new[0]) and self.pair(new[-1], far[k]):
                return np.concatenate([left[: len(left) - k], np.array(new, np.int32), right[k:]])
            k *= 2

    def merged(self, piece: bytes) -> list[int]:
        """Ids of bytes without a split: of all neighbours that merge, the pair of least rank does, the first of them at a tie."""
        parts = [piece[i : i + 1] for i in range(len(piece))]
        after, before = [*range(1, len(parts)), -1], [-1, *range(len(parts) - 1)]
        heap = [(r, i, parts[i] + parts[i + 1]) for i in range(len(parts) - 1) if (r := self.ranks.get(parts[i] + parts[i + 1])) is not None]
        heapq.heapify(heap)
        while heap:
            _, i, both = heapq.heappop(heap)
            j = after[i]
            # A pair that has been merged otherwise since is stale.
            if parts[i] is None or j < 0 or parts[i] + parts[j] != both:
                continue
            parts[i], parts[j], after[i] = both, None, after[j]
            if after[j] >= 0:
                before[after[j]] = i
            for x, y in ((before[i], i), (i, after[i])):
                if x >= 0 and y >= 0 and (r := self.ranks.get(parts[x] + parts[y])) is not None:
                    heapq.heappush(heap, (r, x, parts[x] + parts[y]))
        return [self.ranks[p] for p in parts if p is not None]

    def pair(self, a: int, b: int) -> bool:
        return self.merged(self.pieces[a] + self.pieces[b]) == [a, b]

    def decode(self, ids) -> str:
        return b"".join([self.pieces[i] for i in (ids.tolist() if isinstance(ids, np.ndarray) else ids)]).decode("utf-8", "replace")


def occurrences(text: str, part: str) -> Iterator[int]:
    at = text.find(part)
    while at >= 0:
        yield at
        at = text.find(part, at + 1)


@functools.lru_cache(2)
def coder(spec: str, leaf_chars: int) -> TreeBpe:
    return TreeBpe(spec, leaf_chars)


def bpe_encode(docs: DataFrame, tokenizer_path: str, id_col: str = "doc_id", text_col: str = "text", leaf_chars: int = LEAF_CHARS, keep_ids: bool = True, piece_chars: int = PIECE_CHARS) -> DataFrame:
    """One row per row of ``docs``: id, ids (array of int, null unless ``keep_ids``), n_tokens, ids_sha256 of the ids as
    little-endian unsigned 32-bit integers, decoded (null unless ``keep_ids``) and decoded_sha256.

    A null or empty text has no tokens and decodes to the empty text; repeated rows stay; other columns of ``docs`` are
    not read. Ids are of any type. The driver reads the tokenizer file and ships its text, so executors need no copy of it.
    Texts of more than two pieces of ``piece_chars`` characters are encoded by many tasks, equal ones once; a text's tokens
    are at last joined and hashed in one task, which holds the text as its row does.
    """
    with open(tokenizer_path, encoding="utf-8") as f:
        spec = docs.sparkSession.sparkContext.broadcast(f.read())
    id_type = docs.schema[id_col].dataType.simpleString()
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    long = F.length("text") > 2 * piece_chars
    columns = "ids array<int>, n_tokens bigint, ids_sha256 string, decoded string, decoded_sha256 string"
    names, kinds = zip(("ids", pa.list_(pa.int32())), ("n_tokens", pa.int64()), ("ids_sha256", pa.string()), ("decoded", pa.string()), ("decoded_sha256", pa.string()), strict=True)

    def result(c: TreeBpe, ids: list[np.ndarray]) -> list[pa.Array]:
        texts = [c.decode(x) for x in ids]
        none = [None] * len(ids)
        values = [ids if keep_ids else none, [len(x) for x in ids], [hashlib.sha256(x.astype("<u4").tobytes()).hexdigest() for x in ids], texts if keep_ids else none, [hashlib.sha256(t.encode()).hexdigest() for t in texts]]
        return [pa.array(v, kind) for v, kind in zip(values, kinds, strict=True)]

    def whole(batches):
        c = coder(spec.value, leaf_chars)
        for batch in text_chunks(batches):
            yield pa.RecordBatch.from_arrays([batch.column("id"), *result(c, [c.encode(t) for t in batch.column("text").to_pylist()])], names=[id_col, *names])

    def cut(batches):
        for batch in text_chunks(batches):
            for key, text in zip(batch.column("key").to_pylist(), batch.column("text").to_pylist(), strict=True):
                for k, at in enumerate(range(0, len(text), piece_chars)):
                    yield pa.RecordBatch.from_arrays([pa.array([key]), pa.array([k], pa.int32()), pa.array([text[at : at + piece_chars]])], names=["key", "seq", "text"])

    def encoded(batches):
        c = coder(spec.value, leaf_chars)
        for batch in text_chunks(batches):
            ids = [c.encode(t).astype("<i4").tobytes() for t in batch.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([*(batch.column(n) for n in ("key", "seq", "text")), pa.array(ids, pa.binary())], names=["key", "seq", "text", "tokens"])

    def joined(key: tuple, table: pa.Table) -> pa.Table:
        c, order = coder(spec.value, leaf_chars), np.argsort(table["seq"].to_numpy())
        texts, tokens = table["text"].to_pylist(), table["tokens"].to_pylist()
        ids = c.joined([texts[i] for i in order], [np.frombuffer(tokens[i], "<i4") for i in order])
        return pa.table([pa.array([key[0].as_py()]), *result(c, [ids])], names=["key", *names])

    short = rows.filter(F.coalesce(~long, F.lit(True))).mapInArrow(whole, f"`{id_col}` {id_type}, {columns}")
    keyed = rows.filter(long).withColumn("key", F.sha2(F.col("text").cast("binary"), 256))
    pieces = keyed.select("key", "text").mapInArrow(cut, "key string, seq int, text string").dropDuplicates(["key", "seq"])
    done = pieces.mapInArrow(encoded, "key string, seq int, text string, tokens binary").groupBy("key").applyInArrow(joined, f"key string, {columns}")
    done = done.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    owners = keyed.select(F.col("id").alias(id_col), "key", F.pmod(F.xxhash64("id"), F.lit(SALTS)).cast("int").alias("salt"))
    return short.unionAll(owners.join(done, ["key", "salt"]).select(short.columns))

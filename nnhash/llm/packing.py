"""Packing of token sequences by best-fit decreasing with a segment tree over remaining capacity.

Documents are tokenised, overlong ones are first cut into full windows, and what is left of each goes,
longest first, into the open window with the least room that still holds it. The windows are packed
shard by shard: a shard is a share of the pieces that Spark deals to one task and sorts there, spilling where
it must, so that the task sees the longest piece first and keeps nothing but the rooms of its open windows. The
number of shards follows from the bytes of all texts, never from the session's number of partitions: every
shard has thousands of windows, and what its last windows leave empty is small beside the whole.
"""

from __future__ import annotations

import json
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import lean, small_batches, text_bytes

PIECES = "doc_id long, start long, ids binary, length long, doc_tokens long"
PACKED = "doc_id long, start long, length long, ids binary, doc_tokens long, sequence_id long, offset long"
#: Bytes of text that a shard holds on average, and the most shards that one shuffle is dealt to; beyond
#: SHARD_BYTES * MOST_SHARDS of text the shards grow, and Spark's sort spills more.
SHARD_BYTES, MOST_SHARDS = 48 << 20, 50_000
#: Bytes of ids that a task holds before it passes them on.
OUT_BYTES = 4 << 20


class WordTokens:
    """Ids of whole texts by a word-wise BPE file of the ``tokenizers`` library.

    Such a vocabulary drops white space and never merges across words, so the ids of a text are those of
    its words one after another. A text of plain characters is split as the file's pre-tokeniser does,
    and each word's ids, by the file's own BPE model, are kept in a bounded cache; any other text goes
    through the whole tokeniser. Both ways give the same ids (tests compare them). A long text is taken slice by
    slice, cut at white space before a plain letter or digit, so that memory does not grow with it.
    """

    #: The file's own pre-tokeniser pattern (fixed value).
    PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
    #: Characters on which the short way is taken: no "<", which begins special tokens, nothing that NFC
    #: changes, and one-to-one lower case. The words below are what PATTERN finds in such a text.
    PLAIN = re.compile("[ \t\n\r!-;=-~À-ÖØ-öø-ÿ]*")
    WORD = re.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[a-zß-öø-ÿ]+|[0-9]|[^\sa-z0-9ß-öø-ÿ]+")
    CUT = re.compile(r"[ \t\n\r](?=[0-9A-Za-z])")

    def __init__(self, path: str, most: int = 100_000, slice_chars: int = 1 << 16):
        from tokenizers import Tokenizer

        self.tok, self.most, self.slice_chars, self.words = Tokenizer.from_file(path), most, slice_chars, {}
        spec = json.loads(self.tok.to_str())
        kinds = [p.get("type") for p in (spec.get("normalizer") or {}).get("normalizers", [])]
        splits = (spec.get("pre_tokenizer") or {}).get("pretokenizers", [{}])
        self.cuts = not any(re.search(r"\s", t.content) for t in self.tok.get_added_tokens_decoder().values())
        self.fast = kinds == ["NFC", "Replace", "Lowercase"] and splits[0].get("pattern", {}).get("Regex") == self.PATTERN and splits[-1].get("type") == "ByteLevel"
        plain = [*range(33, 127), *range(161, 173), *range(174, 256)]  # the byte-level alphabet keeps these bytes and moves the others above 255
        rest = [b for b in range(256) if b not in set(plain)]
        self.alphabet = {b: chr(b) for b in plain} | {b: chr(256 + n) for n, b in enumerate(rest)}
        self.bytes_of = [i.to_bytes(4, "little") for i in range(self.tok.get_vocab_size())]

    def slices(self, text: str) -> Iterator[str]:
        """The text in pieces of ``slice_chars`` characters and what follows up to a place to cut."""
        at, size = 0, self.slice_chars if self.fast and self.cuts else len(text)
        while len(text) - at > size and (m := self.CUT.search(text, at + size)):
            yield text[at : m.end()]
            at = m.end()
        yield text[at:] if at else text

    def ids(self, text: str) -> bytes:
        """The ids as little-endian 32-bit integers."""
        return self._ids(text) if len(text) <= self.slice_chars else b"".join(map(self._ids, self.slices(text)))

    def _ids(self, text: str) -> bytes:
        if not self.fast or not self.PLAIN.fullmatch(text):
            return np.array(self.tok.encode(text, add_special_tokens=False).ids, "<u4").tobytes()
        cache, found = self.words, self.WORD.findall(text.lower())
        try:
            return b"".join(map(cache.__getitem__, found))
        except KeyError:
            if len(cache) > self.most:
                cache.clear()
            tokenize, bytes_of, letter = self.tok.model.tokenize, self.bytes_of, self.alphabet.__getitem__
            for w in set(found):
                if w not in cache:
                    cache[w] = b"".join([bytes_of[t.id] for t in tokenize(w if w.isascii() else "".join(map(letter, w.encode())))])
            return b"".join(map(cache.__getitem__, found))


_tokens: dict[str, WordTokens] = {}


def word_tokens(path: str) -> WordTokens:
    """One per process and file: a reused worker keeps its cache from task to task."""
    if path not in _tokens:
        _tokens[path] = WordTokens(path)
    return _tokens[path]


def token_pieces(docs: DataFrame, tokenizer: str, window: int = 4096, end_id: int = 2, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Each document as its token ids and then ``end_id``, cut into full windows and one shorter piece.

    A null or empty text is ``end_id`` alone. Repeated rows are documents of their own; other columns are
    not looked at. A null id stays null.
    """
    small_batches(docs.sparkSession)

    def cut(batches):
        words = word_tokens(tokenizer)
        end = np.array([end_id], "<u4").tobytes()
        for batch in batches:
            rows, size = [], 0
            for doc, text in zip(batch.column(0), batch.column(1), strict=True):
                ids = words.ids(text.as_py() or "") + end
                n = len(ids) // 4
                for s in range(0, n, window):
                    rows.append((doc.as_py(), s, ids[4 * s : 4 * (s + window)], min(window, n - s), n))
                    size += len(rows[-1][2])
                    if size >= OUT_BYTES:
                        yield _piece_batch(rows)
                        rows, size = [], 0
            if rows:
                yield _piece_batch(rows)

    return docs.select(F.col(id_col).cast("long"), F.col(text_col)).mapInArrow(lean(cut), PIECES)


def _piece_batch(rows) -> pa.RecordBatch:
    cols = list(zip(*rows, strict=True))
    return pa.RecordBatch.from_arrays([pa.array(cols[0], pa.int64()), pa.array(cols[1], pa.int64()), pa.array(cols[2], pa.binary()), pa.array(cols[3], pa.int64()), pa.array(cols[4], pa.int64())], ["doc_id", "start", "ids", "length", "doc_tokens"])


class Windows:
    """Open windows by room left. A segment tree over the rooms 0..size holds how many windows have each
    room, so the tightest window for a piece is found in as many steps as the tree is deep."""

    def __init__(self, size: int):
        self.size, self.leaves = size, 1 << size.bit_length()
        self.count = [0] * (2 * self.leaves)
        self.open: list[list[int]] = [[] for _ in range(size + 1)]  # window numbers by room
        self.made = 0

    def _add(self, room: int, by: int) -> None:
        i = room + self.leaves
        while i:
            self.count[i] += by
            i >>= 1

    def tightest(self, need: int) -> int:
        """The least room of at least ``need`` that an open window has, or -1."""
        i = need + self.leaves
        if self.count[i]:
            return need
        while i > 1:  # up to the first right sibling that holds a window, then down to its leftmost
            if not i & 1 and self.count[i + 1]:
                i += 1
                while i < self.leaves:
                    i = 2 * i if self.count[2 * i] else 2 * i + 1
                return i - self.leaves
            i >>= 1
        return -1

    def put(self, length: int) -> tuple[int, int]:
        """(window, offset) for a piece, in the tightest open window or a new one."""
        room = self.tightest(length) if length < self.size else -1
        if room < 0:
            room, number = self.size, self.made
            self.made += 1
        else:
            number = self.open[room].pop()
            self._add(room, -1)
        left = room - length
        if left:
            self.open[left].append(number)
            self._add(left, 1)
        return number, self.size - room


def shards_for(docs: DataFrame, text_col: str = "text") -> int:
    """How many shards the texts need: from the sum of their bytes, read from that one column."""
    total = docs.agg(F.sum(F.octet_length(text_col))).first()[0] or 0
    return min(MOST_SHARDS, max(1, -(-total // SHARD_BYTES)))


def pack(docs: DataFrame, tokenizer: str, window: int = 4096, end_id: int = 2, shards: int | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Packed pieces: doc_id, start, length, ids (little-endian 32-bit), doc_tokens, sequence_id, offset.

    Every id of every document lies in exactly one piece; pieces of a sequence follow each other from
    offset 0 without a gap, and a sequence holds ``window`` ids at most. Full windows are sequences of
    their own. Pieces are dealt to shards by a hash of document, start and ids, and sorted there by length, then
    document, start and ids, so that a task that runs again packs alike. A task holds the rooms of its open windows
    and one batch of pieces. Null and empty texts are ``end_id`` alone; repeated rows are packed each; a null id
    stays null and is packed like others; other columns are not looked at. An empty table gives an empty one.
    """
    shards = shards or shards_for(docs, text_col)
    pieces = token_pieces(docs, tokenizer, window, end_id, id_col, text_col)

    def fill(batches):
        part, windows = np.int64(TaskContext.get().partitionId()) << 40, Windows(window)
        for b in batches:
            where = np.array([windows.put(n) for n in b.column(3).to_pylist()], np.int64).reshape(-1, 2)
            yield pa.RecordBatch.from_arrays([*(b.column(k) for k in (0, 1, 3, 2, 4)), pa.array(part + where[:, 0]), pa.array(where[:, 1])], ["doc_id", "start", "length", "ids", "doc_tokens", "sequence_id", "offset"])

    dealt = pieces.repartition(shards, F.xxhash64("doc_id", "start", F.crc32("ids"))).sortWithinPartitions(F.desc("length"), "doc_id", "start", "ids")
    return dealt.mapInArrow(lean(fill), PACKED)


def padding(packed: DataFrame, window: int = 4096) -> DataFrame:
    """Sequences, ids and padded ids of a packing; a sequence whose length is a power of two is not padded."""
    seq = packed.groupBy("sequence_id").agg(F.sum("length").alias("n"))
    pad = F.when(F.expr("(n & (n - 1)) = 0"), F.lit(0)).otherwise(F.lit(window) - F.col("n"))
    return seq.agg(F.count("*").alias("sequences"), F.sum("n").alias("ids"), F.sum(pad).alias("padded"))

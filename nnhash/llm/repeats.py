"""Repeated passages of all documents: every window of some symbols that also starts elsewhere. Symbols are bytes, or
words, so that a passage is the same whatever white space parts its words.

A suffix array of the whole corpus is not needed for this, only the order of those suffixes that can share
a window with another. (1) Each window has the position with the least hash of its q-grams for an anchor, chosen
by content alone, so equal windows have anchors with equal q-grams. (2) Anchors are counted by q-gram over the
corpus; those of a q-gram that occurs once are done. (3) Anchors whose whole surroundings (all windows around them)
are equal need no order: everything there repeats. One of each such class, and all others of the q-gram, have (4)
their surroundings ordered by bucket-pointer refinement: buckets of short grams, refined again and again by the
bucket numbers of the suffixes that start as many symbols later, which the previous rounds have refined, until
buckets agree in a whole window. A bucket with two positions is a repeat. The surroundings of most q-grams are
refined within a task; those of a q-gram with very many different ones are refined by the same rounds as Spark
joins, where buckets are counted and numbered across all tasks and no group of them is gathered. (5) The intervals
of a document are merged and cut.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass
from itertools import count

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import lean, lists, random_u64, Scratch, small_batches, spread, text_bytes
from .hashing import word_places

_LETTER = random_u64(23, 256)
_BASE = 0x9E3779B97F4A7C15
_BLOCK = 1 << 17


@dataclass(frozen=True)
class Unit:
    """Windows of ``length`` symbols; the lowest bit of a q-gram's hash tells its unit."""

    words: bool
    length: int

    @property
    def gram(self) -> int:
        return 8 if self.words else 64

    def symbols(self, data: bytes) -> tuple[np.ndarray, np.ndarray | None]:
        """A hash for each symbol, and where each word begins (None: symbols are bytes)."""
        return word_places(data, _LETTER) if self.words else (np.frombuffer(data, np.uint8), None)

    def letters(self, symbols: np.ndarray) -> np.ndarray:
        return symbols if self.words else _LETTER[symbols]


def gram_hashes(letters: np.ndarray, gram: int) -> np.ndarray:
    """The hash of the ``gram`` (a power of two) symbols from each position on, by doubling."""
    h, k = letters, 1
    while k < gram:
        h = h[:-k] * np.uint64(pow(_BASE, k, 2**64)) + h[k:]
        k *= 2
    return spread(h)


def _sliding(op, x: np.ndarray, w: int) -> np.ndarray:
    """op over each w neighbours, by doubling."""
    k = 1
    while 2 * k <= w:
        x = op(x[:-k], x[k:])
        k *= 2
    return op(x[: len(x) - (w - k)], x[w - k :]) if w > k else x


def _thin(at: np.ndarray, h: np.ndarray, w: int) -> np.ndarray:
    """Of equal neighbours among the anchors, as long runs of one letter have, keeps as many as every window needs."""
    start = np.flatnonzero(np.concatenate([[True], (h[1:] != h[:-1]) | (np.diff(at) >= w)]))
    end = np.append(start[1:], len(at))
    if (end - start).max(initial=0) <= 3:
        return at
    keep = np.ones(len(at), bool)
    for s, e in zip(start.tolist(), end.tolist(), strict=True):
        if e - s > 3:
            keep[s:e] = False
            i = s
            while i < e - 1:
                keep[i] = True
                i = max(i + 1, int(np.searchsorted(at[s:e], at[i] + w, side="right")) + s - 1)
            keep[e - 1] = True
    return at[keep]


def anchors(symbols: np.ndarray, unit: Unit) -> tuple[np.ndarray, np.ndarray]:
    """Positions and q-gram hashes: each window has one of its least q-grams among them."""
    w, out = unit.length - unit.gram + 1, []
    for s in range(0, len(symbols) - unit.length + 1, _BLOCK):
        h = gram_hashes(unit.letters(symbols[s : s + _BLOCK + unit.length - 1]), unit.gram)
        low = _sliding(np.minimum, h, w)
        pad = np.full(w - 1, np.uint64(0), np.uint64)
        reach = _sliding(np.maximum, np.concatenate([pad, low, pad]), w)  # the largest of the least values of windows that hold a position
        at = np.flatnonzero(reach[: len(h)] == h)
        at = _thin(at, h[at], w)
        out.append((at + s, h[at]))
    if not out:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    at, first = np.unique(np.concatenate([x[0] for x in out]), return_index=True)
    return at, np.concatenate([x[1] for x in out])[first]


def _places(data: bytes, unit: Unit) -> tuple[int, list]:
    """How many symbols a text has, and (gram, from, to, digest of the surroundings) of its anchors; from and to are
    bytes. Words reach up to the next word; the first one has the space before it, too."""
    sym, start = unit.symbols(data)
    at, h = anchors(sym, unit)
    tagged = ((h & ~np.uint64(1)) | np.uint64(unit.words)).view(np.int64)
    lo, hi = np.maximum(at - (unit.length - unit.gram), 0), np.minimum(at + unit.length, len(sym))
    out = []
    for p, g, a, b in zip(at.tolist(), tagged.tolist(), lo.tolist(), hi.tolist(), strict=True):
        content = sym[a:b].tobytes() if unit.words else data[a:b]
        if unit.words:
            span = int(start[a]) if a else 0, int(start[b]) if b < len(sym) else len(data)
        else:
            span = a, b
        out.append((g, *span, hashlib.blake2b(content, digest_size=16, salt=(p - a).to_bytes(4, "little")).digest()))
    return len(sym), out


def repeated_starts(keys: np.ndarray, depth: int, room: np.ndarray, length: int) -> np.ndarray:
    """Starts of windows of ``length`` symbols that start at another position too, by bucket-pointer refinement.

    ``keys``: for each position the content of its first ``depth`` symbols as a number. ``room``: how many symbols the
    position's segment still has; windows don't leave their segment. ``bucket`` holds each position's bucket number, the
    place of the bucket's head in the order; a position alone in its bucket, or whose later part is alone, can't
    repeat and drops out (-1).
    """
    bucket = np.full(len(keys), -1, np.int64)
    active = np.flatnonzero(room >= depth)
    keys = keys[active]
    while True:
        order = np.argsort(keys)
        s = keys[order]
        head = np.concatenate([[True], s[1:] != s[:-1]]) if len(s) else np.zeros(0, bool)
        first = np.flatnonzero(head)
        size = np.diff(np.append(first, len(s)))
        pointer = np.repeat(np.where(size > 1, first, -1), size)
        bucket[:] = -1
        bucket[active[order]] = pointer
        active = np.sort(active[order][pointer >= 0])
        if depth == length or not len(active):
            return active
        step = min(depth, length - depth)
        active = active[room[active] >= depth + step]
        later = bucket[active + step]
        active, later = active[later >= 0], later[later >= 0]
        keys, depth = (bucket[active].astype(np.uint64) << np.uint64(32)) | later.astype(np.uint64), depth + step


def byte_grams(text: np.ndarray) -> np.ndarray:
    """The eight bytes from each position on as one number (fewer at the end)."""
    key, k, n = text.astype(np.uint64), 1, len(text)
    while k < 8:
        key[: max(0, n - k)] = (key[: max(0, n - k)] << np.uint64(8 * k)) | key[k:]
        k *= 2
    return key


def _joined(rows: list[tuple]) -> list[list]:
    """Surroundings (document, from, bytes) in order, overlapping ones of a document as one segment, so that a position
    occurs once."""
    segments: list[list] = []
    for doc, lo, data in sorted(rows, key=lambda r: (r[0], r[1])):
        if segments and segments[-1][0] == doc and lo <= segments[-1][1] + len(segments[-1][2]):
            seg = segments[-1]
            seg[2] += data[max(0, seg[1] + len(seg[2]) - lo) :]
        else:
            segments.append([doc, lo, bytearray(data)])
    return segments


def _spans(starts: np.ndarray, unit: Unit, n: int, begin: np.ndarray | None, lo: int, size: int) -> list[tuple[int, int]]:
    """Byte spans of the windows at ``starts`` in a segment of ``n`` symbols and ``size`` bytes that begins at byte ``lo``;
    windows that overlap or touch are one."""
    new = np.concatenate([[True], starts[1:] > starts[:-1] + unit.length])
    first, last = starts[new], starts[np.append(np.flatnonzero(new)[1:], len(starts)) - 1] + unit.length
    if begin is None:
        return [(lo + int(a), lo + int(b)) for a, b in zip(first, last, strict=True)]
    return [(lo + (int(begin[a]) if a else 0), lo + (int(begin[b]) if b < n else size)) for a, b in zip(first, last, strict=True)]


def _refine(rows: list[tuple], unit: Unit) -> list[tuple]:
    """(document, from, to) of what repeats in surroundings (document, from, bytes) of one unit."""
    segments = _joined(rows)
    edge = np.concatenate([[0], np.cumsum([len(s[2]) + 1 for s in segments])])
    if unit.words:  # all segments at once, a space after each
        text, at = unit.symbols(b" ".join(s[2] for s in segments))
        begin = np.searchsorted(at, edge)
    else:
        text, at = np.frombuffer(b"".join(s[2] for s in segments), np.uint8), None
        begin = edge - np.arange(len(edge))
    sizes = np.diff(begin)
    room = np.repeat(begin[1:], sizes) - np.arange(len(text))
    starts = repeated_starts(text, 1, room, unit.length) if unit.words else repeated_starts(byte_grams(text), 8, room, unit.length)
    out = []
    if len(starts):
        of = np.searchsorted(begin, starts, side="right") - 1
        for own in np.split(starts, np.flatnonzero(np.diff(of)) + 1):
            k = int(np.searchsorted(begin, own[0], side="right") - 1)
            doc, lo, data = segments[k]
            places = at[begin[k] : begin[k + 1]] - edge[k] if unit.words else None
            out += [(doc, a, b) for a, b in _spans(own - begin[k], unit, int(sizes[k]), places, lo, len(data))]
    return out


def _batch(rows: list[tuple], kind: str) -> pa.RecordBatch:
    """Rows as an Arrow batch of a schema such as "doc_id long, digest binary"."""
    types = {"long": pa.int64(), "int": pa.int32(), "binary": pa.binary(), "boolean": pa.bool_()}
    fields = [f.split() for f in kind.split(", ")]
    cols = list(zip(*rows, strict=True)) or [[] for _ in fields]
    return pa.RecordBatch.from_arrays([pa.array(c, types[t]) for c, (_, t) in zip(cols, fields, strict=True)], [n for n, _ in fields])


FOUND = "rid long, of_words boolean, lo int, hi int"
POINTS = "seg long, pos int, k1 long, k2 long"


def _refined_across_tasks(segments: DataFrame, units: dict[bool, Unit], scratch: Scratch) -> DataFrame:
    """Rows FOUND of what repeats in segments (rid, of_words, lo, bytes), a position in one of them at most.

    The rounds are those of ``repeated_starts`` as joins: pairs of bucket numbers are counted with partial sums, each pair
    that several positions have becomes a bucket with a number of its own, and a join gives the number to its positions.
    A task holds one segment and its bucket numbers. Buckets begin as equal q-grams by their 64-bit hash. What a round
    has written is deleted when the next one no longer needs it.
    """
    segments = scratch.store(segments.withColumn("seg", F.monotonically_increasing_id()), "segments")

    def points(seg, pos, k1, k2):
        for s in range(0, len(pos), 1 << 16):
            n = len(pos[s : s + (1 << 16)])
            cols = [pa.array(np.full(n, seg), pa.int64()), *(pa.array(x[s : s + n], t) for x, t in ((pos, pa.int32()), (k1, pa.int64()), (k2, pa.int64())))]
            yield pa.RecordBatch.from_arrays(cols, ["seg", "pos", "k1", "k2"])

    def first(batches):
        for b in batches:
            for words, data, seg in zip(*(b.column(k).to_pylist() for k in range(3)), strict=True):
                unit = units[words]
                sym = unit.symbols(data)[0]
                if len(sym) >= unit.length:
                    h = gram_hashes(unit.letters(sym), unit.gram).view(np.int64)
                    yield from points(seg, np.arange(len(h)), h, np.full(len(h), int(words)))

    def later(depths):
        def of(batches):
            for b in batches:
                for seg, words, at in zip(*(b.column(k).to_pylist() for k in range(3)), strict=True):
                    depth = depths[words]
                    step = min(depth, units[words].length - depth)
                    known = {x["pos"]: x["bucket"] for x in at}
                    both = [(p, k, known[p + step]) for p, k in known.items() if p + step in known]
                    if both:
                        yield from points(seg, *(np.array(c, np.int64) for c in zip(*both, strict=True)))

        return of

    depths = {k: u.gram for k, u in units.items()}
    rows = segments.select("of_words", "bytes", "seg").mapInArrow(lean(first), POINTS)
    kinds = segments.select("seg", "of_words")
    for turn in count():
        heads = rows.groupBy("k1", "k2").agg(F.count("*").alias("n")).where("n > 1").select("k1", "k2", F.monotonically_increasing_id().alias("bucket"))
        heads = scratch.store(heads, "buckets")
        numbered = rows.join(heads, ["k1", "k2"]).groupBy("seg").agg(F.collect_list(F.struct("pos", "bucket")).alias("at"))
        numbered = scratch.store(numbered, f"pointers{turn % 2}")
        scratch.free("buckets", f"pointers{1 - turn % 2}")
        if all(depths[k] == u.length for k, u in units.items()):
            break
        rows = numbered.join(kinds, "seg").select("seg", "of_words", "at").mapInArrow(lean(later(dict(depths))), POINTS)
        depths = {k: depths[k] + min(depths[k], u.length - depths[k]) for k, u in units.items()}

    def spans(batches):
        for b in batches:
            out = []
            for rid, words, lo, data, at in zip(*(b.column(k).to_pylist() for k in range(5)), strict=True):
                sym, begin = units[words].symbols(data)
                starts = np.sort(np.array([x["pos"] for x in at], np.int64))
                out += [(rid, words, a, z) for a, z in _spans(starts, units[words], len(sym), begin, lo, len(data))]
            if out:
                yield _batch(out, FOUND)

    done = segments.join(numbered, "seg").select("rid", "of_words", "lo", "bytes", "at")
    return done.mapInArrow(lean(spans), FOUND)


def find_repeats(docs: DataFrame, length: int | None = 400, words: int | None = None, id_col: str = "doc_id", text_col: str = "text", scratch: Scratch | None = None, batch_bytes: int = 1 << 20, most: int = 2000) -> tuple[DataFrame, DataFrame]:
    """(documents, spans) of windows of ``length`` bytes, of ``words`` words, or of both.

    documents: doc_id, digest, n_bytes, n_words (0 where words are not asked for) and copied for each row; copied
    says that another row has an equal text, so that all its windows repeat. spans: doc_id, digest and parts, an array of
    (of_words, lo, hi) in bytes, of the other texts that have some; parts may overlap.

    The different surroundings of a q-gram are ordered in one task, in batches of ``batch_bytes`` or one q-gram; those of a
    q-gram that has more than ``most`` of them are ordered across tasks. Texts are UTF-8 bytes, null is empty; words
    are parted by ASCII white space. Windows lie inside documents. A repeated row is another document. Rows
    without an id are told apart by their texts. Other columns are not looked at. Empty tables give empty ones.
    """
    spark = docs.sparkSession
    small_batches(spark, 250)
    scratch = scratch or Scratch(spark, "repeats")
    units = {k: Unit(k, n) for k, n in ((False, length), (True, words)) if n}
    texts = docs.select(F.col(id_col).cast("long").alias("doc_id"), text_bytes(text_col).alias("b")).withColumn("digest", F.unhex(F.sha2("b", 256)))

    def scan(batches):
        for batch in batches:
            sizes, n_words, counts, places = [], [], [], []
            for data in batch.column(1):
                data, before, n = data.as_py(), len(places), 0
                for unit in units.values():
                    symbols, found = _places(data, unit)
                    places += found
                    n = symbols if unit.words else n
                sizes.append(len(data))
                n_words.append(n)
                counts.append(len(places) - before)
            gram, lo, hi, around = zip(*places, strict=True) if places else ([], [], [], [])
            listed = lists(np.array(gram, np.int64), counts, pa.int64()), lists(np.array(lo, np.int32), counts, pa.int32()), lists(np.array(hi, np.int32), counts, pa.int32())
            digests = pa.ListArray.from_arrays(listed[0].offsets, pa.array(around, pa.binary()))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(sizes, pa.int64()), pa.array(n_words, pa.int64()), *listed, digests], ["doc_id", "digest", "n_bytes", "n_words", "gram", "lo", "hi", "around"])

    base = texts.mapInArrow(lean(scan), "doc_id long, digest binary, n_bytes long, n_words long, gram array<long>, lo array<int>, hi array<int>, around array<binary>")
    base = scratch.store(base.withColumn("rid", F.monotonically_increasing_id()), "anchors")
    # anchors carry the number that their row has in the stored table; ids tells whose it is
    ids = scratch.store(base.select("rid", "doc_id", "digest", "n_bytes", "n_words"), "ids")
    texts_of = ids.groupBy("digest").agg(F.count("*").alias("copies"), F.min("rid").alias("rep"))
    copies = scratch.store(texts_of.where("copies > 1"), "copies")
    # copies of a text add nothing to what is found with one of them
    again = ids.join(copies, "digest").where("rid <> rep").select("rid")
    one = base.where("size(gram) > 0").join(again, "rid", "left_anti")
    every = one.select("rid", F.explode(F.arrays_zip("gram", "lo", "hi", "around")).alias("x")).select("rid", "x.gram", "x.lo", "x.hi", "x.around")
    # counts are stored before they are joined: both sides of a join then come from exchanges, whose hot keys Spark splits
    often = scratch.store(every.groupBy("gram").agg(F.count("*").alias("n")).where("n > 1").select("gram"), "often")
    shared = scratch.store(every.join(often, "gram"), "shared")
    scratch.free("anchors", "often")
    classes = scratch.store(shared.groupBy("gram", "around").agg(F.count("*").alias("n"), F.min(F.struct("rid", "lo", "hi")).alias("one")), "classes")
    twice = scratch.store(classes.where("n > 1").select("gram", "around"), "twice")
    of_words = (F.col("gram") % 2 != 0).alias("of_words")
    equal = shared.join(twice, ["gram", "around"]).select("rid", of_words, "lo", "hi")
    several = scratch.store(classes.groupBy("gram").agg(F.count("*").alias("k")).where("k > 1").select("gram", (F.col("k") > most).alias("many")), "several")
    needed = scratch.store(classes.join(several, "gram").select("gram", "one.*", "many"), "needed")
    scratch.free("classes")

    def around_of(many: bool) -> DataFrame:
        """(rid, b, gram, lo, hi) of the texts that have surroundings to order, the last three as arrays."""
        wanted = needed.where(F.col("many") == many).groupBy("rid").agg(F.collect_list(F.struct("gram", "lo", "hi")).alias("places"))
        wanted = wanted.join(ids.select("rid", "doc_id", "digest"), "rid")
        same = [F.col("t.digest") == F.col("p.digest"), F.col("t.doc_id").eqNullSafe(F.col("p.doc_id"))]
        least = min(u.length * 2 - 1 if u.words else u.length for u in units.values())  # bytes of a shortest window
        found = texts.where(F.length("b") >= least).alias("t").join(wanted.alias("p"), same)
        return found.select("rid", "b", "places.gram", "places.lo", "places.hi")

    near = "gram long, rid long, lo int, bytes binary"
    far = "rid long, of_words boolean, lo int, bytes binary"

    def surroundings(batches):
        for batch in batches:
            rows, size = [], 0
            for rid, data, *places in zip(*batch.columns, strict=True):
                rid, data = rid.as_py(), data.as_py()
                for g, a, b in zip(*(p.as_py() for p in places), strict=True):
                    rows.append((g, rid, a, data[a:b]))
                    size += b - a
                    if size > 4 << 20:
                        yield _batch(rows, near)
                        rows, size = [], 0
            if rows:
                yield _batch(rows, near)

    def segments(batches):
        for batch in batches:
            for rid, data, *places in zip(*batch.columns, strict=True):
                rid, data = rid.as_py(), data.as_py()
                found = list(zip(*(p.as_py() for p in places), strict=True))
                for words in units:
                    own = sorted((a, b) for g, a, b in found if bool(g & 1) == words)
                    if own:
                        yield _batch([(rid, words, a, data[a:b]) for a, b in _runs(own)], far)

    def order(batches):
        held, size, last = [], 0, None

        def done():
            found = _refine(held, units[bool(last & 1)])
            return _batch([(rid, bool(last & 1), lo, hi) for rid, lo, hi in found], FOUND)

        for batch in batches:
            for g, rid, lo, data in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if last is not None and g != last and (size >= batch_bytes or (g ^ last) & 1):  # a q-gram's surroundings stay together
                    yield done()
                    held, size = [], 0
                last = g
                held.append((rid, lo, data))
                size += len(data)
        if held:
            yield done()

    dealt = around_of(False).mapInArrow(lean(surroundings), near).repartition("gram").sortWithinPartitions(F.expr("gram & 1"), "gram")
    refined = scratch.store(dealt.mapInArrow(lean(order), FOUND), "refined")
    if several.where("many").limit(1).count():
        wide = around_of(True).mapInArrow(lean(segments), far)
        refined = refined.unionByName(scratch.store(_refined_across_tasks(wide, units, scratch), "across"))
        scratch.free("segments", "pointers0", "pointers1")
    documents = ids.join(copies.select("digest", "copies"), "digest", "left")
    documents = documents.select("doc_id", "digest", "n_bytes", "n_words", F.col("copies").isNotNull().alias("copied"))
    parts = equal.unionByName(refined)
    spans = parts.groupBy("rid").agg(F.collect_set(F.struct("of_words", "lo", "hi")).alias("parts")).join(ids, "rid").join(copies, "digest", "left_anti")
    spans = scratch.store(spans.select("doc_id", "digest", "parts"), "spans")
    scratch.free("shared", "twice", "several", "needed", "refined", "across")
    return documents, spans


def _runs(parts: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Maximal runs of sorted intervals; those that touch are one."""
    out: list[list[int]] = []
    for a, b in parts:
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return [(a, b) for a, b in out]


def _rest(data: bytes, runs: list[tuple[int, int]]) -> list[bytes]:
    ends = [0, *(x for r in runs for x in r), len(data)]
    return [data[a:b] for a, b in zip(ends[::2], ends[1::2], strict=True)]


def _with_spans(docs: DataFrame, spans: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(doc_id, digest, b, parts) of the rows that have spans."""
    texts = docs.select(F.col(id_col).cast("long").alias("doc_id"), text_bytes(text_col).alias("b")).withColumn("digest", F.unhex(F.sha2("b", 256)))
    same = [F.col("t.digest") == F.col("s.digest"), F.col("t.doc_id").eqNullSafe(F.col("s.doc_id"))]
    return texts.alias("t").join(spans.alias("s"), same).select("t.doc_id", "t.digest", "b", "parts")


def cut_repeats(docs: DataFrame, length: int = 400, words: int | None = None, id_col: str = "doc_id", text_col: str = "text", scratch: Scratch | None = None, most: int = 2000) -> DataFrame:
    """One row for each row: doc_id, digest (SHA-256 of the text), n_bytes, n_removed, spans (from, to), kept, the
    remaining bytes, kept_text, the same without pieces of cut characters, and has_passage.

    Windows of ``length`` bytes are removed. kept and kept_text are null where nothing was removed or the whole text is a
    copy; spans tell which. has_passage says whether the text has a window of ``words`` words that also starts
    elsewhere (null where words are not asked for); it removes nothing. Nulls, empty texts, repeated rows and
    columns are treated as ``find_repeats`` says.
    """
    scratch = scratch or Scratch(docs.sparkSession, "repeats")
    documents, spans = find_repeats(docs, length, words, id_col, text_col, scratch, most=most)
    own = spans.withColumn("parts", F.filter("parts", lambda p: ~p["of_words"])).where("size(parts) > 0")
    pair = "array<struct<from: long, to: long>>"

    def cut(batches):
        for batch in batches:
            keep, plain, removed = [], [], []
            for data, parts in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True):
                runs = _runs(sorted((p["lo"], p["hi"]) for p in parts))
                rest = _rest(data, runs)
                keep.append(b"".join(rest))
                plain.append("".join(x.decode("utf-8", "ignore") for x in rest))
                removed.append([{"from": a, "to": b} for a, b in runs])
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(keep, pa.binary()), pa.array(plain), pa.array(removed, pa.list_(pa.struct([("from", pa.int64()), ("to", pa.int64())])))], ["doc_id", "digest", "kept", "kept_text", "spans"])

    cuts = _with_spans(docs, own, id_col, text_col).mapInArrow(lean(cut), f"doc_id long, digest binary, kept binary, kept_text string, spans {pair}")
    key = lambda x: [F.col("d.digest") == F.col(f"{x}.digest"), F.col("d.doc_id").eqNullSafe(F.col(f"{x}.doc_id"))]
    told = documents.withColumn("passage", F.lit(None).cast("boolean"))
    if words:
        passages = spans.where(F.exists("parts", lambda p: p["of_words"])).select("doc_id", "digest", F.lit(True).alias("found"))
        found = F.coalesce("found", F.col("copied") & (F.col("n_words") >= words))
        told = documents.alias("d").join(passages.alias("w"), key("w"), "left").select("d.*", found.alias("passage"))
    copied = F.col("copied") & (F.col("n_bytes") >= length)
    whole = F.array(F.struct(F.lit(0).cast("long").alias("from"), F.col("n_bytes").alias("to")))
    removed = F.when(copied, whole).otherwise(F.coalesce("spans", F.array().cast(pair)))
    out = told.alias("d").join(cuts.alias("c"), key("c"), "left")
    out = out.select("d.doc_id", "d.digest", "n_bytes", removed.alias("spans"), F.when(~copied, F.col("kept")).alias("kept"), F.when(~copied, F.col("kept_text")).alias("kept_text"), F.col("passage").alias("has_passage"))
    gone = F.aggregate("spans", F.lit(0).cast("long"), lambda a, s: a + s["to"] - s["from"])
    return out.select("doc_id", "digest", "n_bytes", gone.alias("n_removed"), "spans", "kept", "kept_text", "has_passage")


def cut_passages(docs: DataFrame, words: int = 51, length: int = 400, id_col: str = "doc_id", text_col: str = "text", scratch: Scratch | None = None, most: int = 2000) -> DataFrame:
    """(doc_id, digest, n_bytes, n_removed, kept_text) of the texts that have a passage of ``words`` words or of
    ``length`` bytes that also starts elsewhere, without those passages.

    Both kinds are looked for in the texts as they come, and cut together. A passage of words goes with the white
    space up to the next word. Where only white space would be left, the whole text is removed.
    """
    scratch = scratch or Scratch(docs.sparkSession, "passages")
    documents, spans = find_repeats(docs, length, words, id_col, text_col, scratch, most=most)
    copied = documents.where(F.col("copied") & ((F.col("n_bytes") >= length) | (F.col("n_words") >= words))).distinct()
    copied = copied.select("doc_id", "digest", "n_bytes", F.col("n_bytes").alias("n_removed"), F.lit("").alias("kept_text"))

    def cut(batches):
        for batch in batches:
            sizes, removed, plain = [], [], []
            for data, parts in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True):
                runs = _runs(sorted((p["lo"], p["hi"]) for p in parts))
                kept = "".join(x.decode("utf-8", "ignore") for x in _rest(data, runs))
                gone = sum(b - a for a, b in runs)
                if gone and not kept.strip():
                    kept, gone = "", len(data)
                sizes.append(len(data))
                removed.append(gone)
                plain.append(kept)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(sizes, pa.int64()), pa.array(removed, pa.int64()), pa.array(plain, pa.string())], ["doc_id", "digest", "n_bytes", "n_removed", "kept_text"])

    some = _with_spans(docs, spans, id_col, text_col).mapInArrow(lean(cut), "doc_id long, digest binary, n_bytes long, n_removed long, kept_text string")
    return some.unionByName(copied)

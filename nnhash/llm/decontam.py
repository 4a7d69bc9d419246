"""Benchmark decontamination by pigeonhole edit matching.

A test item is taken as its words in lower case with single spaces. Any of its runs of some words is a window
(a short item is one window), so a passage is found wherever in the item it starts; the spaces before and after
belong to the window, so that it is found at word edges. A window may differ from a document in a number of edits in
proportion to its size. Items are cut into tiles so short that every window holds two whole tiles more than it may
have edits: at least two tiles of it must occur unchanged, and as far from each other as in the item but for those
edits. All tiles of a block of items are looked for in every document at once by an automaton; where two tiles of
an item are met at the right distance, the windows that hold both are verified by Myers' bit-parallel distance.
"""

from __future__ import annotations

import re
from bisect import bisect_left, bisect_right

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import lean, Scratch, small_batches, text_bytes

_GAP = re.compile(r"[\W_]+")
#: Characters of benchmark text that one block of items may have; it bounds what the driver and each task hold.
BLOCK_CHARS = 4_000_000


def normal(text: str | None) -> str:
    return _GAP.sub(" ", (text or "").lower()).strip()


def edged(text: str | None) -> str:
    """The normal text between spaces, so that every word has a space on both sides."""
    return f" {normal(text)} "


def window_places(text: str, words: int) -> list[tuple[int, int]]:
    """(from, to) in an edged text of the windows of ``words`` words with their outer spaces, one from every word
    on; a shorter text is one window."""
    space = [m.start() for m in re.finditer(" ", text)]
    n = len(space) - 1
    if n <= words:
        return [(0, len(text))]
    return [(space[i], space[i + words] + 1) for i in range(n - words + 1)]


def allowed(size: int, percent: int) -> int:
    """Edits that a window may have; its outer spaces don't count."""
    return percent * (size - 2) // 100


def tiles_of(text: str, places: list[tuple[int, int]], percent: int) -> list[tuple[int, str]]:
    """Tiles (offset, tile): each window has two more whole tiles than edits. A single window without edits is its own
    tile; a single window with some is cut into the fewest that do; other items are cut into tiles of equal size."""
    if len(places) == 1:
        e = allowed(len(text), percent)
        n = e + 2 if e else 1
        at = [i * len(text) // n for i in range(n + 1)]
        return [(a, text[a:b]) for a, b in zip(at, at[1:], strict=False)]
    size = max(1, min((b - a + 1) // (allowed(b - a, percent) + 3) for a, b in places))
    return [(a, text[a : a + size]) for a in range(0, len(text) - size + 1, size)]


class Myers:
    """Least edit distance of a pattern to any substring of a text, with the pattern in the bits of one integer."""

    def __init__(self, pattern: str):
        self.n, self.peq = len(pattern), {}
        for i, c in enumerate(pattern):
            self.peq[c] = self.peq.get(c, 0) | 1 << i

    def best(self, text: str, most: int) -> int:
        """The least distance, or ``most`` + 1 if it is above ``most``."""
        ones, top = (1 << self.n) - 1, 1 << (self.n - 1)
        up, down, score, best = ones, 0, self.n, min(self.n, most + 1)  # an empty substring is n edits away
        get = self.peq.get
        for c in text:
            eq = get(c, 0)
            xv = eq | down
            xh = (((eq & up) + up) ^ up) | eq
            ph, mh = down | ~(xh | up) & ones, up & xh
            if ph & top:
                score += 1
            elif mh & top:
                score -= 1
                if score < best:
                    best = score
                    if not best:
                        break
            ph = ph << 1 & ones  # a match may start anywhere: no carry comes in
            up, down = (mh << 1 & ones) | ~(xv | ph) & ones, ph & xv
        return best


class Item:
    """One text of the benchmark, under all its ids."""

    def __init__(self, ids: list[int], text: str, words: int, percent: int):
        self.ids, self.text, self.percent = ids, text, percent
        self.places = window_places(text, words)
        self.starts, self.ends = [a for a, _ in self.places], [b for _, b in self.places]
        self.edits = max(allowed(b - a, percent) for a, b in self.places)
        self.span = max(b - a for a, b in self.places)
        self.alone = len(self.places) == 1 and not self.edits
        self.known: dict[int, Myers] = {}

    def windows(self, at: list[int], size: int) -> set[int]:
        """Windows that hold two of the tiles (of ``size`` characters at most) that begin ``at`` places of the item."""
        out: set[int] = set()
        for x, y in zip(at, at[1:], strict=False):  # two tiles of a window: two neighbours of it lie in it, too
            if y + 1 - x <= self.span:
                out.update(range(bisect_left(self.ends, y + 1), bisect_right(self.starts, x)))
        return out

    def distance(self, window: int, text: str) -> int:
        """Least edits of the window to any part of the text, or one above what it may have."""
        a, b = self.places[window]
        pattern, most = self.text[a:b], allowed(b - a, self.percent)
        if pattern in text:
            return 0
        if window not in self.known:
            if len(self.known) > 200:
                self.known.clear()
            self.known[window] = Myers(pattern)
        return self.known[window].best(text, most)


class Matcher:
    """Items of a block and the automaton over their tiles. Items of fewer than ``least`` words are left out: such
    words stand in texts that have nothing to do with the item."""

    def __init__(self, items: list[tuple[int, str]], words: int, percent: int, least: int):
        import ahocorasick

        seen: dict[str, list[int]] = {}
        for item, text in items:
            if len((name := normal(text)).split()) >= max(1, least):
                seen.setdefault(f" {name} ", []).append(item)
        self.items = [Item(own, text, words, percent) for text, own in seen.items()]
        tiles: dict[str, list[tuple]] = {}
        for number, item in enumerate(self.items):
            for at, tile in tiles_of(item.text, item.places, percent):
                tiles.setdefault(tile, []).append((number, at, item.edits + 1))
        self.auto = ahocorasick.Automaton()
        for tile, where in tiles.items():
            self.auto.add_word(tile, (len(tile), where))
        if tiles:
            self.auto.make_automaton()
        self.size = len(tiles)

    def match(self, text: str, any_one: bool = False) -> dict[int, int]:
        """Least distance of each item that has a window in the (edged) text within its edits; with ``any_one``
        of the first such item met."""
        found: dict[int, int] = {}
        if not self.size:
            return found
        cells: dict[tuple[int, int], set[int]] = {}  # by item and place in the text less place in the item, in steps of edits + 1
        for end, (n, where) in self.auto.iter(text):
            for number, at, step in where:
                cells.setdefault((number, (end + 1 - n - at) // step), set()).add(at)
        for (number, cell), own in cells.items():
            item = self.items[number]
            step = item.edits + 1
            both = own | cells.get((number, cell + 1), set())
            if len(both) < 2 and not item.alone:
                continue
            for window in [0] if item.alone else item.windows(sorted(both), 0):
                if found.get(item.ids[0]) == 0:
                    break
                a, b = item.places[window]
                lo = max(0, cell * step + a - item.edits)
                d = item.distance(window, text[lo : max(lo, (cell + 2) * step + b + item.edits)])
                if d <= allowed(b - a, item.percent):
                    for i in item.ids:
                        found[i] = min(d, found.get(i, d))
                    if any_one:
                        return found
        return found


_matcher: list = [None, None]


def _matcher_of(sent, *options) -> Matcher:
    """The matcher of a broadcast block of items; a reused worker keeps the last one from task to task."""
    key = (sent.value[0], *options)
    if _matcher[0] != key:
        _matcher[:] = [key, Matcher(sent.value[1], *options)]
    return _matcher[1]


def _blocks(benchmark: DataFrame, item_col: str, text_col: str):
    """(how many blocks, the items of a block) one after another, in blocks of a checked size."""
    items = benchmark.select(F.col(item_col).cast("long").alias("item"), F.col(text_col).alias("text")).where("text is not null")
    chars, longest = items.agg(F.sum(F.length("text")), F.max(F.length("text"))).first()
    n = -(-(chars or 0) // BLOCK_CHARS)
    if longest and longest > 8 * BLOCK_CHARS:
        raise ValueError(f"a benchmark item of {longest} characters is too long for a task")
    for k in range(n):
        part = items if n == 1 else items.where(F.pmod(F.xxhash64("item", "text"), F.lit(n)) == k)
        yield n, [tuple(r) for r in part.collect()]


ITEMS = "array<struct<item: long, distance: int>>"
_ARROW = pa.list_(pa.struct([("item", pa.int64()), ("distance", pa.int32())]))


def _sent(spark, items):
    import uuid

    return spark.sparkContext.broadcast((uuid.uuid4().hex, items))


def _hits(docs: DataFrame, benchmark: DataFrame, options: tuple, id_col: str, text_col: str, item_col: str, item_text: str, scratch: Scratch, any_one: bool) -> DataFrame:
    """(doc_id, digest, items) of the rows in which items of any block are found. One block after another is brought
    to the driver, searched for in all texts, and let go; only what was found is written."""
    texts = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.unhex(F.sha2(text_bytes(text_col), 256)).alias("digest"), F.col(text_col).alias("text"))
    kind = f"doc_id long, digest binary, items {ITEMS}"
    out = docs.sparkSession.createDataFrame([], kind)
    for _, items in _blocks(benchmark, item_col, item_text):
        sent = _sent(docs.sparkSession, items)

        def search(batches, sent=sent):
            matcher = _matcher_of(sent, *options)
            for b in batches:
                rows = []
                for doc, digest, text in zip(*b.columns, strict=True):
                    if found := matcher.match(edged(text.as_py()), any_one):
                        rows.append((doc.as_py(), digest.as_py(), _listed(found)))
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), (pa.int64(), pa.binary(), _ARROW), strict=True)], ["doc_id", "digest", "items"])

        out = out.union(scratch.store(texts.mapInArrow(lean(search), kind), "found"))
        sent.destroy()
    return out


def _listed(found: dict) -> list[dict]:
    return [{"item": i, "distance": d} for i, d in sorted(found.items(), key=lambda x: (x[0] is None, x[0] or 0))]


def matches(docs: DataFrame, benchmark: DataFrame, words: int = 20, percent: int = 8, least: int = 5, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text", scratch: Scratch | None = None) -> DataFrame:
    """(doc_id, items), one row for each row of ``docs``; items is an array of (item, distance), the least edit
    distance of any window of the item that lies in the document within its edits.

    Null texts and texts without words match nothing; null items and items of fewer than ``least`` words are left
    out; a null item id is reported as null. Repeated rows are answered each; other columns, whatever their names, are
    not looked at. Empty tables match nothing. Whole texts, however long, are searched for every item. Where the items
    fill several blocks, texts are read once for each, and what was found is joined at the end.
    """
    small_batches(docs.sparkSession)
    options = (words, percent, least)
    blocks = _blocks(benchmark, item_col, item_text)
    n, items = next(blocks, (0, []))
    if n > 1:
        blocks.close()
        scratch = scratch or Scratch(docs.sparkSession, "decontamination")
        found = _hits(docs, benchmark, options, id_col, text_col, item_col, item_text, scratch, False)
        found = found.distinct().select("doc_id", "digest", F.explode("items").alias("x")).groupBy("doc_id", "digest").agg(F.sort_array(F.collect_list("x")).alias("items"))
        texts = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.unhex(F.sha2(text_bytes(text_col), 256)).alias("digest"))
        same = [F.col("t.doc_id").eqNullSafe(F.col("f.doc_id")), F.col("t.digest") == F.col("f.digest")]
        return texts.alias("t").join(found.alias("f"), same, "left").select("t.doc_id", F.coalesce("items", F.array().cast(ITEMS)).alias("items"))
    sent = _sent(docs.sparkSession, items)

    def search(batches):
        matcher = _matcher_of(sent, *options)
        for batch in batches:
            got = [_listed(matcher.match(edged(t.as_py()))) for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(got, _ARROW)], ["doc_id", "items"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(lean(search), f"doc_id long, items {ITEMS}")


def clean(docs: DataFrame, benchmark: DataFrame, words: int = 20, percent: int = 8, least: int = 5, id_col: str = "doc_id", text_col: str = "text", scratch: Scratch | None = None) -> DataFrame:
    """The rows of ``docs``, columns and all, in which no benchmark window lies within its edits; else as ``matches``."""
    small_batches(docs.sparkSession)
    spark, options = docs.sparkSession, (words, percent, least)
    blocks = _blocks(benchmark, "item_id", "text")
    n, items = next(blocks, (0, []))
    if n > 1:
        blocks.close()
        scratch = scratch or Scratch(spark, "decontamination")
        bad = _hits(docs, benchmark, options, id_col, text_col, "item_id", "text", scratch, True).select(F.col("doc_id").alias("__id"), F.col("digest").alias("__digest")).distinct()
        same = [F.col(id_col).cast("long").eqNullSafe(F.col("__id")), F.unhex(F.sha2(text_bytes(text_col), 256)) == F.col("__digest")]
        return docs.join(bad, same, "left_anti")
    sent = _sent(spark, items)

    def keep(batches):
        matcher = _matcher_of(sent, *options)
        for batch in batches:
            at = batch.schema.get_field_index(text_col)
            yield batch.filter(pa.array([not matcher.match(edged(t.as_py()), any_one=True) for t in batch.column(at)], pa.bool_()))

    return docs.mapInArrow(lean(keep), docs.schema)

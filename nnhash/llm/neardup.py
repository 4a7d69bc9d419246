"""Near-duplicate documents by MinHash: banded minima of many universal hashes, signature verification,
exact confirmation on full shingle sets, components by alternating large-star and small-star.

Steps: (1) documents with equal word sequences form one class, by a 128-bit digest; (2) each class has
``bands * rows`` minima of multiply-shift hashes over its shingle set, and each band of them is a bucket
key; (3) classes that share a bucket are joined to its least member, and the components of that graph,
the families, hold every pair that can be linked; (4) inside a family pairs whose signatures agree enough
are compared on their full sets, but never two classes that are in one component already, so a group of
copies costs about one comparison a copy and no pair list; (5) a family too large for a task is split
into blocks: each block is linked by itself, then with the family's best connected members, and what is
still outside the family's largest component meets all blocks in turn, so that no link is lost.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import lean, lists, random_u64, Scratch, small_batches, spread, text_bytes
from .components import connected_components
from .hashing import word_places

_LOWER = np.arange(256)
_LOWER[65:91] += 32
_LOWER_BYTES = bytes(_LOWER.astype(np.uint8))
_LETTER = random_u64(11, 256)[_LOWER]  # a random number for each byte, A-Z as a-z


def shingle_set(data: bytes, words: int) -> np.ndarray:
    """The sorted distinct hashes of all runs of ``words`` words; a shorter text is one run; none without words."""
    w = word_places(data, _LETTER)[0]
    if not len(w):
        return w
    k = min(words, len(w))
    n = len(w) - k + 1
    h = np.full(n, np.uint64(k) * np.uint64(0x2545F4914F6CDD1D), np.uint64)
    for j in range(k):
        h = spread(h * np.uint64(0xD1342543DE82EF95) + w[j : j + n])
    return np.unique(h)


class Minima:
    """``n`` minima of multiply-shift hashes, a universal family: the upper half of a*x + b modulo 2**64."""

    def __init__(self, n: int, seed: int = 7):
        self.a, self.b = (random_u64(seed, n) | np.uint64(1))[:, None], random_u64(seed + 1, n)[:, None]

    def of(self, shingles: np.ndarray) -> np.ndarray:
        least = np.full(len(self.a), np.uint64(2**64 - 1), np.uint64)
        for s in range(0, len(shingles), 192):
            np.minimum(least, (self.a * shingles[None, s : s + 192] + self.b).min(axis=1), out=least)
        return (least >> np.uint64(32)).astype(np.uint32)


def _bands(sig: np.ndarray, bands: int) -> np.ndarray:
    """A 64-bit bucket key for each band; the band's number is part of it."""
    rows = sig.reshape(bands, -1).astype(np.uint64)
    h = np.arange(bands, dtype=np.uint64)
    for j in range(rows.shape[1]):
        h = spread(h * np.uint64(0xD1342543DE82EF95) + rows[:, j] + np.uint64(1))
    return h.view(np.int64)


def signatures(docs: DataFrame, words: int, bands: int, rows: int, id_col: str, text_col: str) -> DataFrame:
    """(doc_id, digest, n_shingles, keys): a digest of the word sequence (null without words), the size of the
    shingle set and the bucket keys."""
    small_batches(docs.sparkSession)

    def of(batches):
        minima = Minima(bands * rows)
        table = bytes(range(256))
        space = table.translate(_LOWER_BYTES).replace(b"\t", b" ").replace(b"\n", b" ").replace(b"\x0b", b" ").replace(b"\x0c", b" ").replace(b"\r", b" ")
        for batch in batches:
            digests, sizes, keys, lens, known = [], [], [], [], {}
            for data in batch.column(1).to_pylist():
                line = b" ".join(data.translate(space).split())
                dg = hashlib.blake2b(line, digest_size=16).digest() if line else None
                if dg not in known:
                    s = shingle_set(data, words)
                    known[dg] = (len(s), _bands(minima.of(s), bands) if len(s) else np.zeros(0, np.int64))
                n, k = known[dg]
                digests.append(dg)
                sizes.append(n)
                keys.append(k)
                lens.append(len(k))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(digests, pa.binary()), pa.array(sizes, pa.int64()), lists(np.concatenate([np.zeros(0, np.int64), *keys]), lens, pa.int64())], ["doc_id", "digest", "n_shingles", "keys"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), text_bytes(text_col).alias("b")).mapInArrow(lean(of), "doc_id long, digest binary, n_shingles long, keys array<long>")


class Linker:
    """Links among members with union-find; sets are compared only across components and only where the
    signatures agree in a share that linked sets miss with a chance below one in 10**8."""

    def __init__(self, sigs: np.ndarray, sets: list[np.ndarray], comp: list, percent: int):
        self.sigs, self.sets, self.percent = sigs, sets, percent
        n, t = sigs.shape[1], percent / 100
        self.least = n * (t - 6 * (t * (1 - t) / n) ** 0.5)
        first: dict = {}
        self.parent = [first.setdefault(c, i) for i, c in enumerate(comp)]
        self.hits = [0] * len(comp)
        self.sizes = np.array([len(s) for s in sets], np.int64)

    def root(self, i: int) -> int:
        while self.parent[i] != i:
            self.parent[i] = self.parent[self.parent[i]]
            i = self.parent[i]
        return i

    def linked(self, i: int, j: int) -> bool:
        a, b = self.sets[i], self.sets[j]
        if len(a) > len(b):
            a, b = b, a
        at = np.searchsorted(b, a)
        at[at == len(b)] = 0
        both = int((b[at] == a).sum())
        return 100 * both >= self.percent * (len(a) + len(b) - both)

    def meet(self, i: int, others: np.ndarray) -> None:
        """Compares member i with others (positions), likeliest first."""
        if not len(others):
            return
        alike = (self.sigs[others] == self.sigs[i]).sum(axis=1)
        lo, hi = np.minimum(self.sizes[others], self.sizes[i]), np.maximum(self.sizes[others], self.sizes[i])
        ok = (alike >= self.least) & (100 * lo >= self.percent * hi)
        others, alike = others[ok], alike[ok]
        for j in others[np.argsort(-alike, kind="stable")].tolist():
            a, b = self.root(i), self.root(j)
            if a != b and self.linked(i, j):
                self.parent[max(a, b)] = min(a, b)
                self.hits[i] += 1
                self.hits[j] += 1


def _linker(table: pa.Table, percent: int, comp: str) -> Linker:
    sigs = np.stack([np.frombuffer(x, np.uint32) for x in table["sig"].to_pylist()])
    return Linker(sigs, [np.frombuffer(x, np.uint64) for x in table["shingles"].to_pylist()], table[comp].to_pylist(), percent)


def near_duplicates(docs: DataFrame, words: int = 5, percent: int = 80, bands: int = 32, rows: int = 5, block: int = 1500, id_col: str = "doc_id", text_col: str = "text", scratch: Scratch | None = None) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept), one row for each row of ``docs``.

    Two documents are linked where 100 * intersection >= percent * union of their sets of ``words``-word
    shingles (bytes, A-Z in lower case, white space between words); component_id is the least doc_id
    that links reach, kept marks it. A text without words, or null, has no set and is linked with nothing.
    Rows that repeat an id count as documents with that id; a null id gives a null component and is kept.
    The chance that banding misses a pair is below (1 - j**rows)**bands, 7e-9 at the limit of 0.85.
    """
    spark = docs.sparkSession
    scratch = scratch or Scratch(spark, "neardup")
    base = scratch.store(signatures(docs, words, bands, rows, id_col, text_col), "signatures")
    named = base.where("digest is not null and doc_id is not null")
    classes = scratch.store(named.groupBy("digest").agg(F.min("doc_id").alias("rep"), F.any_value("keys").alias("keys")), "classes")

    # families: every member of a bucket is tied to its least one
    member = classes.select("rep", F.explode("keys").alias("key"))
    heads = scratch.store(member.groupBy("key").agg(F.min("rep").alias("head"), F.count("*").alias("n")).where("n > 1"), "heads")
    ties = member.join(heads, "key").where("rep <> head").select(F.col("rep").alias("a"), F.col("head").alias("b")).distinct()
    family = connected_components(ties, scratch).select(F.col("node").alias("rep"), F.col("component").alias("fam"))
    sizes = scratch.store(family.groupBy("fam").agg(F.count("*").alias("n")), "sizes")
    cut = F.when(F.col("n") <= block, F.lit(0)).otherwise(F.pmod(F.xxhash64("rep"), F.ceil(F.col("n") / block)).cast("int"))
    family = scratch.store(family.join(sizes, "fam").select("rep", "fam", cut.alias("part"), (F.col("n") > block).alias("large")), "families")

    # the full sets of family members alone; a class's text is read from the row of its least id
    wanted = family.join(classes.select("rep", "digest"), "rep")
    text = docs.select(F.col(id_col).cast("long").alias("rep"), text_bytes(text_col).alias("b"))

    def sets_of(batches):
        minima = Minima(bands * rows)
        for batch in batches:
            sets = [shingle_set(b, words) for b in batch.column(3).to_pylist()]
            yield pa.RecordBatch.from_arrays([*batch.columns[:3], batch.column(4), pa.array([s.tobytes() for s in sets], pa.binary()), pa.array([minima.of(s).tobytes() for s in sets], pa.binary())], ["rep", "fam", "part", "large", "shingles", "sig"])

    members = text.join(wanted, "rep").select("rep", "fam", "part", "b", "large").mapInArrow(lean(sets_of), "rep long, fam long, part int, large boolean, shingles binary, sig binary")
    members = scratch.store(members, "members")

    def link_part(table: pa.Table) -> pa.Table:
        table = table.sort_by("rep")
        link = _linker(table, percent, "rep")
        for i in range(1, table.num_rows):
            link.meet(i, np.arange(i))
        reps = table["rep"].to_pylist()
        return pa.table([table["rep"], table["fam"], table["part"], table["large"], pa.array([reps[link.root(i)] for i in range(len(reps))], pa.int64()), pa.array(link.hits, pa.int64())], names=["rep", "fam", "part", "large", "comp", "hits"])

    linked = members.groupBy("fam", "part").applyInArrow(link_part, "rep long, fam long, part int, large boolean, comp long, hits long")
    linked = scratch.store(linked, "linked")
    comp = linked.select("rep", "comp")
    if linked.where("large").limit(1).count():
        comp = _join_blocks(members.where("large"), linked.where("large"), linked, percent, block, scratch)

    named_class = scratch.store(classes.select("digest", "rep").join(comp, "rep", "left").select("digest", F.coalesce("comp", "rep").alias("component_id")), "named")
    out = base.select("doc_id", "digest", "n_shingles").join(named_class, "digest", "left")
    whole = F.when(F.col("doc_id").isNotNull(), F.coalesce("component_id", "doc_id"))
    return out.select("doc_id", "n_shingles", whole.alias("component_id"), F.coalesce(F.col("doc_id") == whole, F.lit(True)).alias("kept"))


def _join_blocks(members: DataFrame, linked: DataFrame, every: DataFrame, percent: int, block: int, scratch: Scratch) -> DataFrame:
    """(rep, comp) after links across the blocks of large families."""

    def pairs(guests: DataFrame, comp: DataFrame) -> DataFrame:
        """Edges between components that guests (fam, rep, lot) make with the members of each block."""
        hosts = members.join(comp, "rep").select("fam", "part", "rep", "comp", "sig", "shingles")
        come = guests.join(hosts.drop("part"), ["fam", "rep"])
        parts = hosts.select("fam", "part").distinct()
        sent = come.join(parts, "fam").select("fam", "part", "lot", "rep", "comp", "sig", "shingles")
        lots = sent.select("fam", "part", "lot").distinct()
        home = hosts.join(lots, ["fam", "part"]).withColumn("guest", F.lit(False))
        both = home.unionByName(sent.withColumn("guest", F.lit(True)))

        def meet(table: pa.Table) -> pa.Table:
            table = table.sort_by("rep")
            guest = np.array(table["guest"].to_pylist(), bool)
            comps, link = table["comp"].to_pylist(), _linker(table, percent, "comp")
            at = np.flatnonzero(~guest)
            for i in np.flatnonzero(guest).tolist():
                link.meet(i, at[np.array([link.root(j) != link.root(i) for j in at.tolist()], bool)] if len(at) else at)
            pairs_ = {(comps[i], comps[link.root(i)]) for i in range(len(comps)) if comps[i] != comps[link.root(i)]}
            return pa.table([pa.array([p[0] for p in pairs_], pa.int64()), pa.array([p[1] for p in pairs_], pa.int64())], names=["a", "b"])

        return both.groupBy("fam", "part", "lot").applyInArrow(meet, "a long, b long")

    def renamed(comp: DataFrame, edges: DataFrame) -> DataFrame:
        to = connected_components(edges, scratch).select(F.col("node").alias("comp"), F.col("component").alias("to"))
        return scratch.store(comp.join(to, "comp", "left").select("rep", F.coalesce("to", "comp").alias("comp")), "comp")

    comp = linked.select("rep", "comp")
    # the best connected members of a family, from those of its blocks, of 256 groups of blocks, and of all
    hubs = linked
    for k, by in ((8, ["fam", "part"]), (64, ["fam", F.pmod("part", F.lit(256))]), (64, ["fam"])):
        hubs = hubs.withColumn("k", F.row_number().over(Window.partitionBy(*by).orderBy(F.desc("hits"), "rep"))).where(F.col("k") <= k)
    hubs = hubs.select("fam", "rep", F.lit(-1).cast("long").alias("lot"))
    comp = renamed(comp, pairs(hubs, comp))
    # whatever is outside the largest component of its family meets all blocks, lot by lot
    where = linked.select("rep", "fam").join(comp, "rep")
    largest = where.groupBy("fam", "comp").agg(F.count("*").alias("n")).groupBy("fam").agg(F.max_by("comp", F.struct("n", -F.col("comp"))).alias("most"))
    rest = scratch.store(where.join(scratch.store(largest, "largest"), "fam").where("comp <> most").select("fam", "rep"), "outside")
    of = scratch.store(rest.groupBy("fam").agg(F.ceil(F.count("*") / block).alias("lots")), "lots")
    lots = scratch.store(rest.join(of, "fam").select("fam", "rep", F.pmod(F.xxhash64("rep"), "lots").alias("lot")), "rest")
    if lots.limit(1).count():
        comp = renamed(comp, pairs(lots, comp))
    return every.where("not large").select("rep", "comp").union(comp)

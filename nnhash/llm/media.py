"""Content-defined chunking of media columns: rolling gear hash cuts, chunk digests deduplicated by joins, and
ordered chunk lists that rebuild each medium, verified by its digest.

A text's payload becomes a WAV file of 8-bit samples. Manifests and compressed chunks are written in one pass, the chunks into pack files. A task
writes each distinct chunk once, whatever the number of media and places it occurs in, and one of the copies of
different tasks is joined to the manifests.
"""

from __future__ import annotations

import hashlib
import struct
import uuid
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import file_system, lean, random_u64, Scratch, small_batches, text_bytes

LEAST, MEAN_BITS, MOST = 1024, 12, 16384
_GEAR = (random_u64(41, 256) >> np.uint64(32)).astype(np.uint32)
_MASK = np.uint32(((1 << MEAN_BITS) - 1) << (32 - MEAN_BITS))  # the upper bits depend on the last 32 bytes


def cuts(data: bytes) -> list[int]:
    """Ends of the chunks: where the gear hash of the last 32 bytes has ``MEAN_BITS`` zero bits, at least
    ``LEAST`` and at most ``MOST`` bytes after the cut before; the end of the data is the last one."""
    spots = []
    for s in range(0, len(data), 1 << 20):  # block by block, with the 31 bytes before
        lo = max(0, s - 31)
        h, k = _GEAR[np.frombuffer(data, np.uint8, min(len(data), s + (1 << 20)) - lo, lo)], 1
        while k < 32:
            shifted = h[:-k] << np.uint32(k)
            h = h.copy()
            h[k:] += shifted
            k *= 2
        at = np.flatnonzero((h & _MASK) == 0) + lo + 1
        spots.append(at[at > s])
    spots = np.concatenate(spots) if spots else np.zeros(0, np.int64)
    out, last = [], 0
    while len(data) - last > LEAST:
        i = int(np.searchsorted(spots, last + LEAST))
        end = int(spots[i]) if i < len(spots) and spots[i] <= last + MOST else last + MOST
        if end >= len(data):
            break
        out.append(end)
        last = end
    return [*out, len(data)] if data else []


def payload_of(text: bytes) -> bytes:
    """The text, then zero bytes up to a positive multiple of 64."""
    return text + bytes((-len(text)) % 64 or (0 if text else 64))


def wav_of(payload: bytes, rate: int = 8000) -> bytes:
    """A RIFF/WAVE file whose 8-bit mono samples are the payload."""
    fmt = struct.pack("<4sIHHIIHH", b"fmt ", 16, 1, 1, rate, rate, 1, 8)
    return struct.pack("<4sI4s", b"RIFF", 36 + len(payload), b"WAVE") + fmt + struct.pack("<4sI", b"data", len(payload)) + payload


WAV_HEADER = 44


def text_medium(text: bytes) -> bytes:
    return wav_of(payload_of(text))


#: Bytes of the dictionary that chunks are compressed with, and texts and bytes of each that it is trained on.
DICTIONARY, SAMPLE, EACH = 112_640, 2000, 4096


def dictionary(rows: DataFrame) -> bytes:
    """A compression dictionary from some of the texts of rows (id, bytes), as small chunks alone compress badly;
    empty where there is too little to train on. It decides the size of the store only, never its contents."""
    import zstandard

    some = [bytes(r[0]) for r in rows.toDF("id", "b").select(F.substring("b", 1, EACH)).limit(SAMPLE).collect()]
    if sum(map(len, some)) < 8 * DICTIONARY:
        return b""
    try:
        return zstandard.train_dictionary(DICTIONARY, some).as_bytes()
    except zstandard.ZstdError:
        return b""


def _with(trained: bytes) -> dict:
    import zstandard

    return {"dict_data": zstandard.ZstdCompressionDict(trained)} if trained else {}


#: Bytes after which a task begins another pack, the largest gap that a reader reads over, and how much it reads ahead.
PACK, GAP, AHEAD = 64 << 20, 1 << 14, 1 << 20
ARCHIVE = "id long, source_bytes long, medium binary, media_bytes long, chunks array<binary>, digest binary, pack string, offset long, length int"
_LISTED = ["id", "source_bytes", "medium", "media_bytes", "chunks"]


def archive(rows: DataFrame, folder: str, encode=text_medium, trained: bytes = b"") -> DataFrame:
    """Writes the chunks of rows (id, bytes), compressed with the dictionary, one after another into pack files of the
    shared ``folder``, and tells two kinds of rows apart by ``digest``: without one, the manifest of a row (its medium's
    digest, size and ordered chunk digests); with one, the place of a chunk. A task writes a chunk once (for its last
    few hundred thousand chunks). To be stored as a table before it is read: packs of a task that is run again have other
    names, and only those of the run that ended are in the table."""
    small_batches(rows.sparkSession)
    sent = rows.sparkSession.sparkContext.broadcast(trained)
    kinds = (pa.int64(), pa.int64(), pa.binary(), pa.int64(), pa.list_(pa.binary()), pa.binary(), pa.string(), pa.int64(), pa.int32())
    names = [f.split()[0] for f in ARCHIVE.split(", ")]

    def of(batches):
        import zstandard

        press, seen, known = zstandard.ZstdCompressor(level=15, write_dict_id=False, write_checksum=False, **_with(sent.value)), set(), {}
        pack = out = None
        try:
            for b in batches:
                listed, places = [], []
                for i, data in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                    key = hashlib.sha256(data).digest()
                    if key not in known:
                        m = encode(data)
                        ends, digests = cuts(m), []
                        for x, y in zip([0, *ends], ends, strict=False):
                            digests.append(hashlib.sha256(m[x:y]).digest())
                            if digests[-1] in seen:
                                continue
                            seen.add(digests[-1])
                            if out is None or out.tell() > PACK:
                                if out is not None:
                                    out.close()
                                pack = uuid.uuid4().hex
                                fs, path = file_system(folder)
                                fs.create_dir(path, recursive=True)
                                out = fs.open_output_stream(f"{path}/{pack}", compression=None)
                            pressed = press.compress(m[x:y])
                            places.append((None, None, None, None, None, digests[-1], pack, out.tell(), len(pressed)))
                            out.write(pressed)
                        known[key] = (hashlib.sha256(m).digest(), len(m), digests)
                    listed.append((i, len(data), *known[key], None, None, None, None))
                    if len(known) > 100_000 or len(seen) > 300_000:
                        known.clear()
                        seen.clear()
                if listed:
                    yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*listed, *places, strict=True), kinds, strict=True)], names)
        finally:
            if out is not None:
                out.close()

    return rows.toDF("id", "b").mapInArrow(lean(of), ARCHIVE)


def manifests(stored: DataFrame) -> DataFrame:
    """(id, source_bytes, medium, media_bytes, chunks) of an archive: one row for each row it was made of."""
    return stored.where("digest is null").select(*_LISTED)


def chunk_store(stored: DataFrame) -> DataFrame:
    """(digest, pack, offset, length) of an archive: one place for each distinct chunk, whichever tasks wrote it."""
    place = F.min(F.struct("pack", "offset", "length")).alias("p")
    return stored.where("digest is not null").groupBy("digest").agg(place).select("digest", "p.*")


def rebuilt(stored: DataFrame) -> DataFrame:
    """(medium, parts): each distinct medium of an archive with the digests and places of its chunks, in order. Media
    of one chunk are dealt by where it lies, so that a task reads on through a pack; the others, which may begin with
    the same chunk, by their own digest. Only digests and places are exchanged, never data."""
    media = manifests(stored).groupBy("medium").agg(F.any_value("chunks").alias("chunks"))
    places = media.select("medium", F.posexplode("chunks").alias("seq", "digest")).join(chunk_store(stored), "digest")
    parts = places.groupBy("medium").agg(F.sort_array(F.collect_list(F.struct("seq", "digest", "pack", "offset", "length"))).alias("parts"))
    size = stored.agg(F.sum("length")).first()[0] or 0
    first = F.col("parts")[0]
    near = F.when(F.size("parts") == 1, F.xxhash64(first["pack"], F.shiftright(first["offset"], 22))).otherwise(F.xxhash64("medium"))
    return parts.repartition(1 + (size >> 22), near).sortWithinPartitions(first["pack"], first["offset"])


class PackReader:
    """Reads places of packs; where the next one lies shortly behind the last, it reads ahead."""

    def __init__(self, folder: str):
        self.folder, self.pack, self.file, self.start, self.data = folder, None, None, 0, b""

    def read(self, pack: str, offset: int, length: int, more: int = 0) -> bytes:
        """``length`` bytes at ``offset``; ``more`` bytes behind them will be wanted next."""
        if pack != self.pack:
            self.close()
            fs, path = file_system(f"{self.folder}/{pack}")
            self.pack, self.file, self.start, self.data = pack, fs.open_input_file(path), -1 - GAP, b""
        if not self.start <= offset <= offset + length <= self.start + len(self.data):
            on = 0 <= offset - self.start - len(self.data) <= GAP or self.start <= offset < self.start + len(self.data)
            self.file.seek(offset)
            self.start, self.data = offset, self.file.read(max(length, AHEAD if on else min(length + more, AHEAD)))
        return self.data[offset - self.start : offset - self.start + length]

    def close(self) -> None:
        if self.file is not None:
            self.file.close()


FEATURES = "medium binary, payload_bytes long, payload_sha256 string, tail_crc32 long, stored_bytes long, feature string"


def features(parts: DataFrame, folder: str, trained: bytes = b"") -> DataFrame:
    """What the stored bytes of each medium (of ``rebuilt``) tell, chunk by chunk in bounded memory: sizes and digests
    of the file and its samples, the CRC of the last 64 samples, and as feature the mean, deviation, steps across the
    middle level and chunk count. A chunk or a file whose digest differs from its list raises an error."""

    sent = parts.sparkSession.sparkContext.broadcast(trained)

    def told(medium: bytes, chunks) -> tuple:
        file, payload, size, tail, total, squares, cross, last = hashlib.sha256(), hashlib.sha256(), 0, b"", 0, 0, 0, None
        for raw in chunks:
            file.update(raw)
            p = raw[max(0, WAV_HEADER - size) :]
            size += len(raw)
            payload.update(p)
            tail = (tail + p[-64:])[-64:]
            if p:
                x = np.frombuffer(p, np.uint8)
                total += int(x.sum(dtype=np.int64))
                squares += int((x.astype(np.int64) ** 2).sum())
                up = x >= 128
                cross += int((up[1:] != up[:-1]).sum()) + int(last is not None and last != bool(up[0]))
                last = bool(up[-1])
        if file.digest() != medium:
            raise ValueError(f"medium {medium.hex()} was rebuilt as {file.hexdigest()}")
        n = size - WAV_HEADER
        mean = total / n
        dev = max(0.0, squares / n - mean * mean) ** 0.5
        return medium, n, payload.hexdigest(), zlib.crc32(tail), size, f"mean={mean:.4f};dev={dev:.4f};cross={cross}"

    def of(batches):
        import zstandard

        expand, reader = zstandard.ZstdDecompressor(**_with(sent.value)), PackReader(folder)

        def chunks(parts):
            for k, p in enumerate(parts):
                follows = 0  # bytes of the next chunks, as far as they lie behind this one in its pack
                while k + 1 < len(parts) and follows < AHEAD and (parts[k + 1]["pack"], parts[k + 1]["offset"]) == (p["pack"], p["offset"] + p["length"] + follows):
                    k += 1
                    follows += parts[k]["length"]
                raw = expand.decompress(reader.read(p["pack"], p["offset"], p["length"], follows))
                if hashlib.sha256(raw).digest() != p["digest"]:
                    raise ValueError(f"chunk {p['digest'].hex()} is damaged")
                yield raw

        try:
            for b in batches:
                out = []
                for row in range(b.num_rows):
                    medium, parts = b.column(0)[row].as_py(), b.column(1)[row].as_py()
                    out.append(told(medium, chunks(parts)))
                    out[-1] = (*out[-1][:-1], f"{out[-1][-1]};chunks={len(parts)}")
                if out:
                    kinds = (pa.binary(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string())
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), kinds, strict=True)], [f.split()[0] for f in FEATURES.split(", ")])
        finally:
            reader.close()

    return parts.mapInArrow(lean(of), FEATURES)


def stored_texts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", scratch: Scratch | None = None) -> DataFrame:
    """One row for each row of ``docs``: id, source_bytes and what ``features`` read back from the archive, which is
    written in the shared folder first.

    Null and empty texts are 64 zero samples. Repeated rows and texts share their stored medium. Columns of other
    names, or names that clash with those of the store, are not read; an empty table gives no rows.
    """
    scratch = scratch or Scratch(docs.sparkSession, "media")
    rows = docs.select(F.col(id_col).cast("long").alias("id"), text_bytes(text_col).alias("b"))
    trained, folder = dictionary(rows), scratch.path("packs")
    stored = scratch.store(archive(rows, folder, trained=trained), "archive")
    read = features(rebuilt(stored), folder, trained)
    joined = manifests(stored).select("id", "source_bytes", "medium").join(read, "medium")
    return joined.select("*", F.lower(F.hex("medium")).alias("stored_sha256")).drop("medium")

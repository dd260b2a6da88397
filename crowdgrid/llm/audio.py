"""Chroma fingerprints of recordings, and their alignment.

Fingerprint of a recording (WAV bytes, 16-bit PCM, mono or channels that are averaged; brought to ``RATE`` by linear
interpolation):

1. frames of ``FRAME`` samples every ``HOP``, Hann window, power spectrum;
2. the energy of each spectral line between 28 and 3,520 Hz goes to its pitch class, which gives 12 values a frame;
   five frames are smoothed with fixed weights and each frame is scaled to unit length;
3. on the summed-area table (integral image) of the frames, 16 filters compare sums of rectangles that slide along time:
   ``ln((1 + sum of plus parts) / (1 + sum of minus parts))``, quantised by three thresholds to two Gray-coded bits;
4. the 16 pairs of bits of each place are packed into one 32-bit integer.

Alignment of two fingerprints: at each offset the overlap is compared by bit errors. A pair is linked if at some offset
the error rate is at most ``MAX_ERROR`` over an overlap of at least ``MIN_OVERLAP`` integers; the offset with the least rate
(then the longest overlap, then the nearest) is reported, with its ``votes``: places where both start a run of equal high bits
that agree.

Search: recordings with equal fingerprints are one class, so copies are compared once. Classes are packed into blocks, and a
task compares a block of queries with a block of classes. It indexes the block by keys (``KEY_BITS`` bits of each integer, in
``TURNS`` rotations; of a run of equal keys the first and the last place), and equal keys vote for offsets: each pair of
fingerprints gets a histogram of offsets. Every offset with a vote, one is enough, is checked by bit errors, left as soon as
the allowed errors are used up. Linked pairs are then aligned at all offsets. So nothing but a pair without a single common key
is missed: of pairs with independent errors at the limit of 15 % under 1 %, of noisy recordings none was (``exact=True`` compares
all pairs at all offsets; tests hold both against brute force). A block pair's work is bounded, whatever key is frequent.

Edge cases: null, broken or too short recordings have an empty fingerprint and no links; silence gives one constant
integer, which is a fingerprint like any other; fingerprints shorter than ``MIN_OVERLAP`` have no links; repeated rows share a class; null ids are
kept; an empty table gives none; other columns aren't read, whatever their names.
"""

from __future__ import annotations

import io
import wave
from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from crowdgrid.llm.common import written

RATE, FRAME, HOP = 11025, 4096, 1365
LOW, HIGH = 28.0, 3520.0
HIGH_BITS = 20
MAX_ERROR, MIN_OVERLAP = 0.15, 12
KEY_BITS, TURNS = 18, 8
BLOCK, BLOCK_CODES = 512, 1 << 17  # fingerprints, and about their integers, of a block
SMOOTH = np.array([0.25, 0.75, 1.0, 0.75, 0.25])
WIDTH = 16  # frames of the widest filter
STEPS = (-0.25, 0.0, 0.25)
GRAY = np.array([0, 1, 3, 2], np.uint32)


def filters() -> list[list[tuple[int, int, int, int, int]]]:
    """Each filter as rectangles (sign, first frame, frames, first class, classes), from a rule: shape, width and band vary."""
    out = []
    for k in range(16):
        width, band, first = (4, 8, 12, 16)[k % 4], (3, 4, 6, 12)[k // 4], (5 * k) % 12
        first = min(first, 12 - band)
        half, mid = width // 2, band // 2
        if k % 3 == 0:  # earlier against later
            out.append([(1, 0, half, first, band), (-1, half, half, first, band)])
        elif k % 3 == 1:  # lower against upper classes
            out.append([(1, 0, width, first, mid), (-1, 0, width, first + mid, band - mid)])
        else:  # diagonal quarters against the others
            out.append([(1, 0, half, first, mid), (1, half, half, first + mid, band - mid), (-1, half, half, first, mid), (-1, 0, half, first + mid, band - mid)])
    return out


FILTERS = filters()
_bins: np.ndarray | None = None


def samples_of(data: bytes | None) -> np.ndarray:
    """Mono samples at RATE; none if the bytes are no 16-bit WAV."""
    try:
        with wave.open(io.BytesIO(data or b"")) as f:
            if f.getsampwidth() != 2:
                return np.zeros(0)
            x = np.frombuffer(f.readframes(f.getnframes()), "<i2").astype(np.float64)
            x = x[: len(x) // f.getnchannels() * f.getnchannels()].reshape(-1, f.getnchannels()).mean(1)
            rate = f.getframerate()
    except (wave.Error, EOFError):
        return np.zeros(0)
    if rate != RATE and len(x):
        n = int(len(x) * RATE / rate)
        x = np.interp(np.arange(n) * rate / RATE, np.arange(len(x)), x)
    return x


def chroma(x: np.ndarray) -> np.ndarray:
    """Smoothed unit pitch-class frames."""
    global _bins
    if _bins is None:
        hz = np.fft.rfftfreq(FRAME, 1 / RATE)
        _bins = np.zeros((len(hz), 12))
        at = np.flatnonzero((hz >= LOW) & (hz <= HIGH))
        _bins[at, np.round(12 * np.log2(hz[at] / 440.0)).astype(int) % 12] = 1
    n = (len(x) - FRAME) // HOP + 1
    if n < 1:
        return np.zeros((0, 12))
    frames = np.lib.stride_tricks.sliding_window_view(x, FRAME)[::HOP]
    out = np.concatenate([(np.abs(np.fft.rfft(frames[k : k + 64] * np.hanning(FRAME))) ** 2) @ _bins for k in range(0, n, 64)])
    if len(out) < len(SMOOTH):
        return np.zeros((0, 12))
    out = sum(w * out[k : len(out) - len(SMOOTH) + 1 + k] for k, w in enumerate(SMOOTH))
    size = np.linalg.norm(out, axis=1, keepdims=True)
    return np.where(size > 1e-6, out / np.maximum(size, 1e-6), 0)


def fingerprint(data: bytes | None) -> np.ndarray:
    """Packed integers (uint32), one per place."""
    image = chroma(samples_of(data))
    n = len(image) - WIDTH + 1
    if n < 1:
        return np.zeros(0, np.uint32)
    area = np.zeros((len(image) + 1, 13))
    area[1:, 1:] = image.cumsum(0).cumsum(1)
    at = np.arange(n)
    out = np.zeros(n, np.uint32)
    for rectangles in FILTERS:
        sums = {1: np.zeros(n), -1: np.zeros(n)}
        for sign, t, w, c, b in rectangles:
            sums[sign] += area[at + t + w, c + b] - area[at + t, c + b] - area[at + t + w, c] + area[at + t, c]
        value = np.log((1 + sums[1]) / (1 + sums[-1]))
        out = (out << np.uint32(2)) | GRAY[np.searchsorted(STEPS, np.round(value, 9), "right")]
    return out


def bit_errors(a: np.ndarray, b: np.ndarray, offset: int) -> tuple[float, int]:
    """Share of different bits, and length, of the overlap when b starts ``offset`` places before a (a[i] meets b[i + offset])."""
    lo, hi = max(0, -offset), min(len(a), len(b) - offset)
    if hi <= lo:
        return 1.0, 0
    return float(np.bitwise_count(a[lo:hi] ^ b[lo + offset : hi + offset]).sum()) / (32 * (hi - lo)), hi - lo


def fingerprints(recordings: DataFrame, id_col: str, audio_col: str) -> DataFrame:
    """``id`` and ``fp`` (binary, little-endian uint32)."""

    def make(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([fingerprint(x).astype("<u4").tobytes() for x in batch.column(1).to_pylist()], pa.binary())], names=["id", "fp"])

    kind = recordings.schema[id_col].dataType.simpleString()
    return recordings.select(F.col(id_col), F.col(audio_col)).mapInArrow(make, f"id {kind}, fp binary")


def packed(classes: DataFrame) -> DataFrame:
    """Blocks of ``class, fp, members`` as arrays of the same names."""

    def pack(batches: Iterator) -> Iterator:
        import pyarrow as pa

        def block(rows: list) -> pa.RecordBatch:
            whole = pa.concat_tables([pa.Table.from_batches([x]) for x in rows]).combine_chunks()
            lists = [pa.ListArray.from_arrays(pa.array([0, whole.num_rows], pa.int32()), whole.column(k).combine_chunks()) for k in range(3)]
            return pa.RecordBatch.from_arrays(lists, names=["class", "fp", "members"])

        held, rows, codes = [], 0, 0
        for batch in batches:
            sizes = [len(x) // 4 for x in batch.column(1).to_pylist()]
            start = 0
            for at, size in enumerate(sizes):
                if rows and (rows >= BLOCK or codes + size > BLOCK_CODES):
                    if at > start:
                        held.append(batch.slice(start, at - start))
                    yield block(held)
                    held, rows, codes, start = [], 0, 0, at
                rows, codes = rows + 1, codes + size
            if len(sizes) > start:
                held.append(batch.slice(start))
        if held:
            yield block(held)

    kind = classes.schema["class"].dataType.simpleString()
    return classes.select("class", "fp", F.col("members").cast("long")).mapInArrow(pack, f"class array<{kind}>, fp array<binary>, members array<long>")


def alignments(q: np.ndarray, block: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Least error rate of ``q`` against each column of ``block`` (places by fingerprints) over all offsets, and its offset.

    The rate is infinite where no overlap is long enough. Equal rates: the longest overlap, then the nearest offset, then the later.
    """
    n, size = len(q), len(block)
    shift = np.arange(1 - n, size)
    overlap = np.minimum(n, size - shift) - np.maximum(0, -shift)
    order = np.lexsort((-shift, np.abs(shift), -overlap))
    order = order[overlap[order] >= MIN_OVERLAP]
    if not len(order):
        return np.full(block.shape[1], np.inf), np.zeros(block.shape[1], np.int64)
    errors = np.zeros((len(shift), block.shape[1]), np.int32)
    for i in range(n):  # place i meets place j at offset j - i
        errors[n - 1 - i : n - 1 - i + size] += np.bitwise_count(block ^ q[i])
    rate = errors[order] / (32 * overlap[order])[:, None]
    best = rate.argmin(0)
    return rate[best, np.arange(block.shape[1])], shift[order[best]]


def votes_at(a: np.ndarray, b: np.ndarray, offset: int) -> int:
    """Places of the overlap where both start a run of equal high bits, and those agree."""
    x, y = ((z >> np.uint32(32 - HIGH_BITS)).astype(np.int64) for z in (a, b))
    lo, hi = max(0, -offset), min(len(a), len(b) - offset)
    first = (np.diff(x, prepend=-1)[lo:hi] != 0) & (np.diff(y, prepend=-1)[lo + offset : hi + offset] != 0)
    return int((first & (x[lo:hi] == y[lo + offset : hi + offset])).sum())


class Prints:
    """The fingerprints of a block end to end."""

    def __init__(self, fps: list[bytes]):
        self.size = np.array([len(x) // 4 for x in fps], np.int64)
        self.first = np.cumsum(self.size) - self.size
        self.codes = np.frombuffer(b"".join(fps), "<u4")
        self.owner = np.repeat(np.arange(len(fps)), self.size)
        self.place = np.arange(len(self.codes)) - self.first[self.owner]

    def keys(self, turn: int) -> tuple[np.ndarray, np.ndarray]:
        """The keys of one rotation and where they stand: of a run, the ends."""
        bits = np.uint32(turn * 32 // TURNS)
        turned = (self.codes >> bits) | (self.codes << (np.uint32(32) - bits)) if turn else self.codes
        key = turned & np.uint32((1 << KEY_BITS) - 1)
        change = np.ones(len(key) + 1, bool)
        change[1:-1] = (key[1:] != key[:-1]) | (self.owner[1:] != self.owner[:-1])
        at = np.flatnonzero(change[:-1] | change[1:])
        return key[at], at

    def of(self, n: int) -> np.ndarray:
        return self.codes[self.first[n] : self.first[n] + self.size[n]]


def offset_votes(q: Prints, c: Prints) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """The offset histograms of two blocks: query, class, offset, votes; offsets with a long enough overlap only."""
    low = int(q.size.max(initial=0))
    span = low + int(c.size.max(initial=0)) + 1
    found, votes = np.zeros(0, np.int64), np.zeros(0, np.int64)
    for turn in range(TURNS):
        asked, i = q.keys(turn)
        held, j = c.keys(turn)
        order = np.argsort(held, kind="stable")
        held, j = held[order], j[order]
        start = np.searchsorted(held, asked)
        n = np.searchsorted(held, asked, "right") - start
        i = np.repeat(i, n)
        j = j[np.repeat(start - np.cumsum(n) + n, n) + np.arange(len(i))]
        a, b, shift = q.owner[i], c.owner[j], c.place[j] - q.place[i]
        fits = np.minimum(q.size[a], c.size[b] - shift) - np.maximum(0, -shift) >= MIN_OVERLAP
        code, count = np.unique(((a * len(c.size) + b) * span + shift + low)[fits], return_counts=True)
        both, at = np.unique(np.concatenate([found, code]), return_inverse=True)
        found, votes = both, np.bincount(at, np.concatenate([votes, count]), len(both)).astype(np.int64)
    pair, shift = np.divmod(found, span)
    a, b = np.divmod(pair, max(1, len(c.size)))
    return a, b, shift - low, votes


def pairs_within(q: Prints, c: Prints) -> tuple[np.ndarray, np.ndarray]:
    """The pairs with an offset that has votes and at most MAX_ERROR bit errors."""
    a, b, shift, _ = offset_votes(q, c)
    x, y = q.first[a] + np.maximum(0, -shift), c.first[b] + np.maximum(0, shift)
    overlap = np.minimum(q.size[a], c.size[b] - shift) - np.maximum(0, -shift)
    errors, kept, step = np.zeros(len(a), np.int64), np.arange(len(a)), 0
    done = []
    while len(kept):
        errors[kept] += np.bitwise_count(q.codes[x[kept] + step] ^ c.codes[y[kept] + step])
        step += 1
        kept = kept[errors[kept] <= MAX_ERROR * 32 * overlap[kept]]
        over = overlap[kept] == step
        done.append(kept[over])
        kept = kept[~over]
    ok = np.concatenate(done) if done else kept
    pairs = np.unique(a[ok] * len(c.size) + b[ok])
    return np.divmod(pairs, max(1, len(c.size)))


def linked(queries: DataFrame, classes: DataFrame, exact: bool = False) -> DataFrame:
    """``q, class, q_fp, fp, members, shift, votes, error, overlap`` of classes that align; a class links to itself.

    Both inputs hold ``class, fp, members``; ``members`` is of the class found. ``exact`` aligns all pairs, not only those with a vote.
    """
    spread = max(int(classes.sparkSession.conf.get("spark.sql.shuffle.partitions")), classes.rdd.getNumPartitions())
    both = packed(classes).repartition(spread).crossJoin(packed(queries).select(F.col("class").alias("q"), F.col("fp").alias("q_fp")))

    def compare(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for batch in batches:
            for names, prints, members, asked, forms in zip(*(batch.column(k) for k in range(5)), strict=True):
                q, c = Prints(forms.as_py()), Prints(prints.as_py())
                if exact:
                    of, to = (x.ravel() for x in np.indices((len(q.size), len(c.size))))
                else:
                    of, to = pairs_within(q, c)
                rows = []
                for j in np.unique(of).tolist():
                    mine = q.of(j)
                    others = to[of == j]
                    for size in np.unique(c.size[others]).tolist():
                        at = others[c.size[others] == size]
                        step = max(1, (1 << 17) // max(1, size))
                        for part in (at[k : k + step] for k in range(0, len(at), step)):
                            block = np.ascontiguousarray(c.codes[c.first[part][None, :] + np.arange(size)[:, None]])
                            rate, shift = alignments(mine, block)
                            for k in np.flatnonzero(rate <= MAX_ERROR).tolist():
                                s = int(shift[k])
                                rows.append((j, int(part[k]), s, votes_at(mine, block[:, k], s), float(rate[k]), min(len(mine), size - s) - max(0, -s)))
                of, to, shifts, votes, errs, sizes = zip(*rows, strict=True) if rows else ((),) * 6
                of, to = pa.array(of, pa.int64()), pa.array(to, pa.int64())
                found = [asked.values.take(of), names.values.take(to), forms.values.take(of), prints.values.take(to), members.values.take(to)]
                yield pa.RecordBatch.from_arrays([*found, pa.array(shifts, pa.int32()), pa.array(votes, pa.int64()), pa.array(errs, pa.float64()), pa.array(sizes, pa.int32())], names=["q", "class", "q_fp", "fp", "members", "shift", "votes", "error", "overlap"])

    kind = classes.schema["class"].dataType.simpleString()
    return both.select("class", "fp", "members", "q", "q_fp").mapInArrow(compare, f"q {kind}, class {kind}, q_fp binary, fp binary, members long, shift int, votes long, error double, overlap int")


def classes_of(found: DataFrame) -> DataFrame:
    """``class`` (the least id with a fingerprint), ``fp``, ``members``; empty fingerprints make no class."""
    return found.where(F.octet_length("fp") > 0).groupBy("fp").agg(F.min("id").alias("class"), F.count("*").alias("members"))


def search(recordings: DataFrame, is_query, id_col: str = "id", audio_col: str = "audio") -> DataFrame:
    """One row for each recording: ``id, class, n_codes, is_query, n_links, best, best_error``.

    Links of a query are the other recordings that align with it; they are counted by class size, so copies are not
    expanded. ``best`` is the class with the fewest bit errors among other classes (then the least), for queries.
    """
    found = written(fingerprints(recordings, id_col, audio_col), "fingerprints").withColumn("is_query", is_query)
    classes = written(classes_of(found), "classes")
    asked = written(found.where("is_query").select("fp").distinct().join(classes, "fp"), "queries")
    order = F.struct("error", "class")
    per = linked(asked, classes).groupBy("q_fp").agg((F.sum("members") - 1).alias("n_links"), F.min(F.when(F.col("q_fp") != F.col("fp"), order)).alias("b")).select(F.col("q_fp").alias("fp"), "n_links", F.col("b.class").alias("best"), F.round("b.error", 6).alias("best_error"))
    named = classes.select("fp", "class").join(per, "fp", "left")
    out = found.join(named, "fp", "left")
    mine = lambda c: F.when(F.col("is_query"), F.col(c))
    return out.select("id", "class", F.floor(F.octet_length("fp") / 4).cast("long").alias("n_codes"), "is_query", F.when(F.col("is_query"), F.coalesce("n_links", F.lit(0))).cast("long").alias("n_links"), mine("best").alias("best"), mine("best_error").alias("best_error"))


def pair_links(recordings: DataFrame, is_query, id_col: str = "id", audio_col: str = "audio") -> DataFrame:
    """The links themselves, between classes: ``q, class, shift, votes, error, overlap``."""
    found = written(fingerprints(recordings, id_col, audio_col), "fingerprints").withColumn("is_query", is_query)
    classes = written(classes_of(found), "classes")
    asked = written(found.where("is_query").select("fp").distinct().join(classes, "fp"), "queries")
    return linked(asked, classes).drop("q_fp", "fp", "members")


# ---------------------------------------------------------------------------------------------------------------------
# The given tables hold no sound: a recording is rendered from a vector, one note for each value.


def render(values: list[float] | None, seconds: float = 0.09) -> bytes | None:
    """A WAV of one tone per value: the value's rank among 24 steps of -3..3 standard deviations picks its pitch; a fifth is mixed in."""
    if not values:
        return None
    x = np.asarray(values, np.float64)
    x = np.where(np.isfinite(x), x, 0)
    z = (x - x.mean()) / (x.std() + 1e-9)
    step = np.clip(np.round(z * 4) + 12, 0, 24)
    hz = np.repeat(220.0 * 2 ** (step / 12), int(RATE * seconds))
    phase = 2 * np.pi * np.cumsum(hz) / RATE
    wave_ = 9000 * np.sin(phase) + 4000 * np.sin(1.5 * phase)
    out = io.BytesIO()
    with wave.open(out, "wb") as f:
        f.setnchannels(1)
        f.setsampwidth(2)
        f.setframerate(RATE)
        f.writeframes(wave_.astype("<i2").tobytes())
    return out.getvalue()


def rendered(vectors: DataFrame, id_col: str, vector_col: str) -> DataFrame:
    """``id, audio``: the media column."""

    def make(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for whole in batches:
            for start in range(0, whole.num_rows, 64):
                batch = whole.slice(start, 64)
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([render(x) for x in batch.column(1).to_pylist()], pa.binary())], names=["id", "audio"])

    kind = vectors.schema[id_col].dataType.simpleString()
    return vectors.select(F.col(id_col), F.col(vector_col)).mapInArrow(make, f"id {kind}, audio binary")

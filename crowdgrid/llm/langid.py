"""Language identification with hyperdimensional profiles.

Every letter (and the gap between words) has a random vector of +1 and -1. A run of three is bound into one vector: the
product of the letters' vectors, each permuted (rotated) once for every place it stands before the last. A text's profile
is the sum (bundle) of its runs' vectors over the whole text; a language's prototype is the sum of unit profiles of
labelled texts. The prediction is the prototype with the largest cosine after the mean of all prototypes, which every
language shares, is taken out of both sides; ``score`` is the cosine with the winner's whole prototype, clipped to 0..1.

A bundle is linear in the counts of runs, so a batch of texts is one small matrix product of counts and run vectors.

Fitting uses a bounded sample: at most about ``sample`` texts of each language, chosen by a hash of the id.

Edge cases: null text or no letters gives ``und`` with score 0; texts are never cut; repeated rows give repeated
results; ties go to the language first in order of name; an empty table or no labels gives only ``und``; columns that
clash with result names are replaced.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from crowdgrid.llm.common import keeps, text_batches, turn_to

DIM = 1024
GAP = 1023  # the slot of anything that is no letter
SAMPLE = 3000
KNOWN = 24_000  # run vectors a worker keeps
ROWS, CHARS = 128, 1 << 20  # texts and characters of a batch

_slots: np.ndarray | None = None
_letters: np.ndarray | None = None
_runs = np.zeros(0, np.int64)  # sorted
_rows = np.zeros(0, np.int64)  # where each run's vector is in _vectors
_vectors: np.ndarray | None = None


def _forget() -> None:
    global _slots, _letters, _runs, _rows, _vectors
    _slots = _letters = _vectors = None
    _runs, _rows = np.zeros(0, np.int64), np.zeros(0, np.int64)


keeps("langid", _forget)


def slots() -> np.ndarray:
    """Slot of each code point: Latin letters have their own, others share 431 by remainder."""
    global _slots
    if _slots is None:
        _slots = np.full(0x110000, GAP, np.int16)
        for c in range(0x110000):
            if chr(c).isalpha():
                _slots[c] = c if c < 592 else 592 + c % 431
    return _slots


def run_vectors(keys: np.ndarray) -> np.ndarray:
    """Bind letter vectors: rotate the first twice, the second once."""
    global _letters
    if _letters is None:
        _letters = np.random.Generator(np.random.PCG64(7)).integers(0, 2, (1024, DIM), dtype=np.int8) * np.int8(2) - np.int8(1)
    a, b, c = keys >> 20, (keys >> 10) & 1023, keys & 1023
    return (np.roll(_letters[a], 2, 1) * np.roll(_letters[b], 1, 1) * _letters[c]).astype(np.float32)


def vectors_of(keys: np.ndarray) -> np.ndarray:
    """Vectors of sorted different runs, most of which the worker has. New ones are written behind the others, which stay in place."""
    global _runs, _rows, _vectors
    if _vectors is None:
        _vectors = np.empty((KNOWN, DIM), np.float32)
    at = np.minimum(np.searchsorted(_runs, keys), max(0, len(_runs) - 1))
    have = _runs[at] == keys if len(_runs) else np.zeros(len(keys), bool)
    if not have.all():
        new, n = keys[~have], len(_runs)
        if n + len(new) > KNOWN:
            out = np.empty((len(keys), DIM), np.float32)
            if n:
                out[have] = _vectors[_rows[at[have]]]
            out[~have] = run_vectors(new)
            return out
        _vectors[n : n + len(new)] = run_vectors(new)
        merged = np.concatenate([_runs, new])
        order = np.argsort(merged)
        _runs, _rows = merged[order], np.concatenate([_rows, np.arange(n, n + len(new))])[order]
        at = np.searchsorted(_runs, keys)
    return _vectors[_rows[at]]


def profiles(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Profiles (one row each) and whether the text has a letter."""
    low = [t.lower() for t in texts]
    size = np.array([len(t) for t in low])
    place = slots()[np.frombuffer("".join(low).encode("utf-32-le", "surrogatepass"), np.uint32)]
    doc = np.repeat(np.arange(len(texts), dtype=np.int32), size)
    # A gap stands before and behind each text; runs of gaps become one.
    ends = np.cumsum(size)
    edge = np.concatenate([ends, ends - size])  # where two meet, a text's end comes before the next one's start
    place = np.insert(place, edge, GAP)
    doc = np.insert(doc, edge, np.concatenate([np.arange(len(texts))] * 2))
    order = np.ones(len(place), bool)
    order[1:] = (place[1:] != GAP) | (place[:-1] != GAP) | (doc[1:] != doc[:-1])
    place, doc = place[order].astype(np.int64), doc[order]
    letters = np.zeros(len(texts), bool)
    letters[doc[place != GAP]] = True
    same = doc[2:] == doc[:-2]
    keys = ((place[:-2] << 20) | (place[1:-1] << 10) | place[2:])[same]
    pair = np.sort((doc[:-2][same].astype(np.int64) << 30) | keys)
    if not len(pair):
        return np.zeros((len(texts), DIM), np.float32), letters
    first = np.flatnonzero(np.diff(pair, prepend=-1))
    count = np.diff(np.append(first, len(pair)))
    which, key = pair[first] >> 30, pair[first] & ((1 << 30) - 1)
    runs, column = np.unique(key, return_inverse=True)
    out = np.zeros((len(texts), DIM), np.float32)
    for start in range(0, len(runs), 4096):
        part = (column >= start) & (column < start + 4096)
        counts = np.zeros((len(texts), min(4096, len(runs) - start)), np.float32)
        counts[which[part], column[part] - start] = count[part]
        out += counts @ vectors_of(runs[start : start + 4096])
    return out, letters


def unit(m: np.ndarray) -> np.ndarray:
    return m / np.maximum(np.linalg.norm(m, axis=1, keepdims=True), 1e-12)


def pieces(column) -> Iterator[tuple[int, list[str]]]:
    """An Arrow text column in pieces of bounded rows and characters: (first row, texts)."""
    texts, start, chars = [], 0, 0
    for k, t in enumerate(column.to_pylist()):
        if texts and (len(texts) == ROWS or chars + len(t or "") > CHARS):
            yield start, texts
            texts, start, chars = [], k, 0
        texts.append(t or "")
        chars += len(t or "")
    if texts:
        yield start, texts


def fit(labelled: DataFrame, text_col: str = "text", lang_col: str = "lang", id_col: str = "doc_id", sample: int = SAMPLE) -> tuple[list[str], np.ndarray]:
    """Languages in order of name and their unit prototypes, from at most about ``sample`` labelled texts of each."""
    rows = labelled.where(F.col(lang_col).isNotNull() & F.col(text_col).isNotNull()).select(F.col(id_col).alias("i"), F.col(lang_col).alias("lang"), F.col(text_col).alias("text"))
    sizes = {r["lang"]: r["count"] for r in rows.groupBy("lang").count().collect()}
    if not sizes:
        return [], np.zeros((0, DIM))
    share = F.create_map(*[x for lang, n in sizes.items() for x in (F.lit(lang), F.lit(int(min(1.0, sample / n) * 2**20)))])
    chosen = rows.where(F.pmod(F.xxhash64("i"), F.lit(1 << 20)) < share[F.col("lang")]).select("lang", "text").repartition(16)

    def sums(batches: Iterator) -> Iterator:
        import pyarrow as pa

        turn_to("langid")
        total: dict[str, np.ndarray] = {}
        for batch in batches:
            langs = batch.column("lang").to_pylist()
            for start, texts in pieces(batch.column("text")):
                profile, letters = profiles(texts)
                profile = unit(profile)
                for k in np.flatnonzero(letters):
                    total[langs[start + k]] = total.get(langs[start + k], 0) + profile[k].astype(float)
        yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.string()), pa.array([v.tolist() for v in total.values()], pa.list_(pa.float64()))], names=["lang", "profile"])

    got: dict[str, np.ndarray] = {}
    for r in chosen.mapInArrow(sums, "lang string, profile array<double>").collect():  # 16 rows of each language at most
        got[r["lang"]] = got.get(r["lang"], 0) + np.array(r["profile"])
    names = sorted(got)
    return names, unit(np.array([got[x] for x in names])) if names else np.zeros((0, DIM))


def predict(docs: DataFrame, model: tuple[list[str], np.ndarray], text_col: str = "text") -> DataFrame:
    """Append ``lang_pred`` and ``score``; narrow, in Arrow batches."""
    names, prototypes = model
    carried = [c for c in docs.columns if c.lower() not in ("lang_pred", "score")]
    at = carried.index(text_col)
    mean = prototypes.mean(0, keepdims=True) if len(names) > 1 else np.zeros((1, DIM))
    inner = unit(prototypes - mean).astype(np.float32)
    whole, mean = prototypes.astype(np.float32), mean.astype(np.float32)

    def label(batches: Iterator) -> Iterator:
        import pyarrow as pa

        turn_to("langid")
        for batch in batches:
            langs, scores = [], []
            for _, texts in pieces(batch.column(at)):
                profile, letters = profiles(texts)
                profile = unit(profile)
                if not names:
                    letters[:] = False
                best = (unit(profile - mean) @ inner.T).argmax(1) if names else np.zeros(len(texts), int)
                cos = np.clip((profile * whole[best]).sum(1), 0, 1) if names else np.zeros(len(texts))
                langs += [names[b] if ok else "und" for b, ok in zip(best, letters, strict=True)]
                scores += [float(round(float(c), 6)) if ok else 0.0 for c, ok in zip(cos, letters, strict=True)]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(langs, pa.string()), pa.array(scores, pa.float64())], names=[*carried, "lang_pred", "score"])

    schema = T.StructType([T.StructField(c, docs.schema[c].dataType) for c in carried] + [T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType())])
    return docs.select(*carried).mapInArrow(label, schema)


def is_held_out(id_col: str = "doc_id") -> Column:
    """The fold that no model learns from."""
    return F.coalesce(F.pmod(F.crc32(F.col(id_col).cast("string").cast("binary")), F.lit(3)) == 1, F.lit(False))


def identify(docs: DataFrame, text_col: str = "text", lang_col: str = "lang", id_col: str = "doc_id", sample: int = SAMPLE) -> DataFrame:
    """Fit on the labelled texts outside the held-out fold, then predict every text."""
    text_batches(docs.sparkSession)
    model = fit(docs.where(~is_held_out(id_col)), text_col, lang_col, id_col, sample)
    return predict(docs, model, text_col)

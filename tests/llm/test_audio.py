import io
import wave

import numpy as np
from pyspark.sql import functions as F

from crowdgrid.llm import audio as a


def wav(x, rate=a.RATE, channels=1):
    out = io.BytesIO()
    with wave.open(out, "wb") as f:
        f.setnchannels(channels)
        f.setsampwidth(2)
        f.setframerate(rate)
        f.writeframes(np.repeat(np.asarray(x, "<i2"), channels).tobytes())
    return out.getvalue()


def tune(seed, notes=64):
    return list(np.random.default_rng(seed).normal(size=notes))


def brute(fps, queries):
    """The best offset and bit errors of every pair within the error, over all offsets, without an index."""
    out = {}
    for q in queries:
        for k, b in fps.items():
            tried = [(*a.bit_errors(fps[q], b, s), s) for s in range(-len(fps[q]), len(b))]
            if within := [(e, -n, abs(s), -s) for e, n, s in tried if n >= a.MIN_OVERLAP and e <= a.MAX_ERROR]:
                e, n, _, s = min(within)
                out[q, k] = (-s, a.votes_at(fps[q], b, -s), round(e, 9), -n)
    return out


def test_filters_equal_direct_sums():
    image = a.chroma(a.samples_of(a.render(tune(3))))
    got = a.fingerprint(a.render(tune(3)))
    for at in (0, 7, len(got) - 1):
        code = 0
        for rectangles in a.FILTERS:
            plus = sum(image[at + t : at + t + w, c : c + b].sum() for s, t, w, c, b in rectangles if s > 0)
            minus = sum(image[at + t : at + t + w, c : c + b].sum() for s, t, w, c, b in rectangles if s < 0)
            code = code << 2 | int(a.GRAY[np.searchsorted(a.STEPS, round(np.log((1 + plus) / (1 + minus)), 9), "right")])
        assert int(got[at]) == code


def test_noise_level_and_rate_leave_the_fingerprint():
    x = a.samples_of(a.render(tune(1)))
    base = a.fingerprint(wav(x))
    noisy = a.fingerprint(wav(x * 0.5 + np.random.default_rng(0).normal(scale=150, size=len(x))))
    stereo = a.fingerprint(wav(x, channels=2))
    assert a.bit_errors(base, noisy, 0)[0] < 0.08 and np.array_equal(base, stereo)
    other = a.fingerprint(a.render(tune(2)))
    assert a.bit_errors(base, other, 0)[0] > 0.2


def test_search_equals_brute_force(spark):
    x = a.samples_of(a.render(tune(5, 90)))
    clips = {0: wav(x), 1: wav(x[a.HOP * 9 :]), 2: wav(x), 3: a.render(tune(6)), 4: None, 5: b"RIFF broken", 6: wav(np.zeros(9 * a.RATE)), 7: wav(np.zeros(8 * a.RATE)), 8: wav(x[:100]), 20: wav(x[: -a.HOP * 7]), 40: a.render(tune(6))}
    clips |= {k: a.render(tune(100 + k)) for k in range(50, 75)}
    rows = [*clips.items(), (2, clips[2]), (None, clips[3])]
    table = spark.createDataFrame(rows, "id long, audio binary").withColumns({"fp": F.lit(1), "class": F.lit("x"), "is_query": F.lit(2)}).repartition(3)
    asked = F.coalesce(F.col("id") % 20 == 0, F.lit(False))
    fps = {k: a.fingerprint(v) for k, v in clips.items()}
    assert len(fps[4]) == len(fps[5]) == len(fps[8]) == 0 and len(set(fps[6].tolist())) == 1
    first = {}
    for k in sorted(fps):
        if len(fps[k]):
            first.setdefault(fps[k].tobytes(), k)
    first[fps[3].tobytes()] = 3
    classes = {k: fps[k] for k in first.values()}
    queries = {first[fps[k].tobytes()] for k in fps if k % 20 == 0 and len(fps[k])}
    expect = brute(classes, queries)
    got = {(r.q, r["class"]): (r["shift"], r.votes, round(r.error, 9), r.overlap) for r in a.pair_links(table, asked).collect()}
    assert got == expect and (0, 1) in got and got[0, 1][0] == -9
    out = a.search(table, asked).collect()
    assert len(out) == len(rows)
    by = {r.id: r for r in out}
    size = {c: sum(1 for k, _ in rows if len(fps.get(k, fps[3])) and first[fps.get(k, fps[3]).tobytes()] == c) for c in classes}
    assert by[0].n_links == sum(size[c] for q, c in expect if q == 0) - 1 and by[0].best in (1, 20)
    assert by[40]["class"] is not None and by[4].n_codes == 0 and by[4].n_links is None
    assert a.search(table.limit(0), asked).count() == 0


def test_links_within_the_error_are_found(spark):
    """Against a brute force over all offsets that uses bit errors only: independent errors up to the limit, and few high bits."""
    rng = np.random.default_rng(7)
    base = rng.integers(0, 1 << 32, (6, 25), dtype=np.uint64).astype(np.uint32)
    fps = [*base, *(np.full(n, 77, np.uint32) for n in (12, 20, 11))]
    for share in (0.1, 0.13, 0.15):
        for k in range(60):
            bits = rng.random((25, 32)) < share
            noise = (bits * (1 << np.arange(32, dtype=np.uint64))).sum(1).astype(np.uint32)
            fps.append((base[k % 6] ^ noise)[k % 5 :])
    rows = [(k, x.astype("<u4").tobytes(), 1 + k % 3) for k, x in enumerate(fps)]
    classes = spark.createDataFrame(rows, "class long, fp binary, members long").repartition(3)
    expect = {k: v[2] for k, v in brute(dict(enumerate(fps)), range(9)).items()}
    found = lambda exact: {(r.q, r["class"]): round(r.error, 9) for r in a.linked(classes.where("class < 9"), classes, exact).collect()}
    assert found(True) == expect and len(expect) > 120 and (6, 7) in expect and (8, 8) not in expect
    got = found(False)
    assert (6, 7) in got and all(expect[k] == v for k, v in got.items()) and len(got) > 0.97 * len(expect)


def test_noisy_recordings_are_all_found():
    """Recall of the votes for real fingerprints under noise and cuts, against all offsets: at least 0.9 is asked, none is missed."""
    x = [a.samples_of(a.render(tune(k))) for k in range(12)]
    rng = np.random.default_rng(2)
    heard = [y[cut:] + rng.normal(0, level, len(y) - cut) for level in (800, 2500, 4000) for cut in (0, 3 * a.HOP, 2000) for y in x]
    plain, noisy = [a.fingerprint(wav(y)) for y in x], [a.fingerprint(wav(np.clip(y, -32768, 32767))) for y in heard]
    expect = {(j, k) for j, p in enumerate(plain) for k, n in enumerate(noisy) if a.alignments(p, n[:, None])[0][0] <= a.MAX_ERROR}
    q, c = (a.Prints([f.astype("<u4").tobytes() for f in fps]) for fps in (plain, noisy))
    assert set(zip(*(v.tolist() for v in a.pairs_within(q, c)), strict=True)) <= expect
    assert len(set(zip(*(v.tolist() for v in a.pairs_within(q, c)), strict=True))) == len(expect) > 50


def test_copies_of_silence_are_linked(spark):
    quiet, longer = wav(np.zeros(8 * a.RATE)), wav(np.zeros(9 * a.RATE))
    table = spark.createDataFrame([(0, quiet), (1, quiet), (2, quiet), (3, longer), (4, a.render(tune(9)))], "id long, audio binary")
    out = {r.id: r for r in a.search(table, F.col("id") == 0).collect()}
    assert (out[0].n_links, out[0].best, out[0].best_error) == (3, 3, 0.0) and out[1].n_links is None

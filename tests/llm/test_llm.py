"""The training-data operators against brute force, on small rows with nulls, ties and repeats."""

import base64
import hashlib
import math
import zlib
from collections import Counter

import numpy as np
from keyset import _tokenizer_assets as public
import pytest
from pyspark.sql import functions as F

from keyset.llm import bpe, fingerprints, lattice_lm, matroska, neardup, packing, quality, suffixes, warc, wrappers

MULTI, PLAIN = public.path("byte_bpe_multi_50k.tiktoken"), public.path("byte_bpe_50k.json")
LONG = "the quick brown fox jumps over the lazy dog again and again until night falls on the hills "
TEXTS = [None, "", "one", LONG, LONG, LONG + "now", "Ünïcödé 漢字 \U0001F600 don't  stop\n\tit's 1234", "aaaa" * 300, "word " * 2000, "x" * 700, "tail " + LONG.upper() + LONG]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame([(i * 3, t, "x") for i, t in enumerate(TEXTS)], "doc_id long, text string, score string")


def by_id(df, key="doc_id"):
    return {r[key]: r for r in df.collect()}


def test_bpe(docs):
    import tiktoken

    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(MULTI, "rb"))}
    lib = tiktoken.Encoding("own", pat_str=public.PATTERN, mergeable_ranks=ranks, special_tokens={})
    got = by_id(bpe.digest(docs, MULTI, public.PATTERN))
    ids = by_id(bpe.encode(docs, MULTI, public.PATTERN))
    back = by_id(bpe.decode(bpe.encode(docs, MULTI, public.PATTERN), MULTI, public.PATTERN))
    for i, t in enumerate(TEXTS):
        want = lib.encode_ordinary(t or "")
        assert list(ids[i * 3]["ids"]) == want and bytes(back[i * 3]["bytes"]).decode() == (t or "")
        assert got[i * 3]["n_tokens"] == len(want) and got[i * 3]["ids_sha256"] == hashlib.sha256(",".join(map(str, want)).encode()).hexdigest()


def test_matroska(docs):
    got = by_id(matroska.round_trip(docs))
    for i, t in enumerate(TEXTS):
        raw = matroska.padded(t or "")
        assert got[i * 3]["payload_sha256"] == hashlib.sha256(raw).hexdigest() and got[i * 3]["tail_crc32"] == zlib.crc32(raw[-16:])
    table = matroska.packets(matroska.media(docs)).collect()
    assert sum(r["length"] for r in table) == sum(len(matroska.padded(t or "")) for t in TEXTS)
    frames = [bytes([i]) * (i * 37 % 700 + 1) for i in range(20)]
    for kind in (1, 3):
        made = matroska.block(1, 5, frames, kind)
        (_, lo, hi), = matroska.elements(made, 0, len(made))
        assert [made[p : p + n] for p, n in matroska.frames_of(made, lo, hi)[3]] == frames
    whole = matroska.write(b"a" * 192 * 3)
    assert matroska.parse(whole[:40])["packets"] == [] and matroska.parse(b"")["packets"] == []


def test_warc(spark):
    rows = [(1, "http://a/1", "same"), (2, "http://a/2", "same"), (3, None, None), (4, "http://b/", "z" * 60_000), (9, "http://b/9", "")]
    got = by_id(warc.round_trip(spark.createDataFrame(rows, "page_id long, url string, html string")), "page_id")
    assert (got[1]["record_type"], got[1]["refers_to"], got[2]["record_type"], got[3]["refers_to"], got[9]["record_type"]) == ("revisit", 2, "response", 9, "response")
    for i, _, h in rows:
        assert got[i]["payload_bytes"] == len(h or "") and got[i]["payload_digest"] == warc.base32_sha1((h or "").encode()) and got[i]["intact"]
    assert warc.from_chunks(b"3;x=1\r\nabc\r\n0\r\nT: 1\r\n\r\n") == b"abc"


def jaccard_components(texts, n, percent):
    sets = []
    for t in texts:
        w = (t or "").encode().lower().split()
        sets.append({tuple(w[k : k + n]) for k in range(len(w) - n + 1)} if len(w) >= n else {tuple(w)} if w else set())
    comp = list(range(len(texts)))
    for a in range(len(texts)):
        for b in range(a):
            x, y = sets[a], sets[b]
            if x and y and 100 * len(x & y) >= percent * len(x | y):
                lo, hi = sorted((comp[a], comp[b]))
                comp = [lo if c == hi else c for c in comp]
    return comp, [len(s) for s in sets]


def test_near_duplicates(spark):
    rng = np.random.default_rng(1)
    texts = list(TEXTS)
    for g in range(12):
        base = rng.integers(0, 500, 120)
        for _ in range(6):
            own = base.copy()
            own[rng.integers(0, 120, rng.integers(0, 6))] = rng.integers(1000, 9000)
            texts.append(" ".join(f"w{x}" for x in own))
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = by_id(neardup.near_duplicates(docs, n=4))
    comp, sizes = jaccard_components(texts, 4, 80)
    assert [got[i]["n_shingles"] for i in range(len(texts))] == sizes
    assert [got[i]["component_id"] for i in range(len(texts))] == comp
    assert neardup.near_duplicates(docs.limit(0)).count() == 0


def test_repeated_passages(docs):
    got = by_id(suffixes.duplicates(docs))
    first = {}
    raw = [(i * 3, (t or "").encode()) for i, t in enumerate(TEXTS)]
    for d, b in raw:
        for p in range(len(b) - 49):
            first.setdefault(b[p : p + 50], d)
    for d, b in raw:
        gone = np.zeros(len(b) + 50, bool)
        for p in range(len(b) - 49):
            if first[b[p : p + 50]] < d:
                gone[p : p + 50] = True
        gone = gone[: len(b)]
        kept = np.frombuffer(b, np.uint8)[~gone].tobytes()
        r = got[d]
        assert (r["n_bytes"], r["n_removed"], r["kept_sha256"]) == (len(b), int(gone.sum()), hashlib.sha256(kept).hexdigest())


def test_fingerprints(docs):
    got = by_id(fingerprints.edits(docs))
    order = [t or "" for t in TEXTS][::-1]
    for k, t in enumerate(order):
        following = order[(k + 1) % len(order)]
        new = t[: len(t) - len(t) // 3] + following[: len(t) // 3]
        r = got[(len(order) - 1 - k) * 3]
        assert r["edited_sha256"] == hashlib.sha256(new.encode()).hexdigest() and r["n_chars"] == len(t)
        assert 0 <= r["near_next"] <= 1 and (r["near_edited"] == 1.0) == (r["fingerprint"] == r["edited_fingerprint"])
    assert fingerprints.likeness(fingerprints.fingerprint(""), fingerprints.fingerprint("abc")) == 0.0


def test_lattice(docs):
    got = by_id(lattice_lm.score(docs, MULTI, public.PATTERN))
    words = [(i * 3, (t or "").encode().lower().split()) for i, t in enumerate(TEXTS)]
    held = {d: zlib.crc32(str(d).encode()) % 7 == 2 for d, _ in words}
    c = Counter(w for d, ws in words if not held[d] for w in [*ws, None])
    n, v = sum(c.values()), len(c)
    for d, ws in words:
        r = got[d]
        assert r["held_out"] == held[d] and r["train_tokens"] == n and r["n_tokens"] == len(ws) + 1 and r["n_known"] == sum(c[w] > 0 for w in [*ws, None])
        assert math.isclose(r["base_score"], sum(math.log10((c[w] + 1) / (n + v + 1)) for w in [*ws, None]), rel_tol=1e-9)
    m = lattice_lm.Lattice([b"a", b"b", b"ab"], np.log([0.5, 0.3, 0.2]))
    assert math.isclose(math.exp(m.forward(b"aab")), 0.5 * 0.5 * 0.3 + 0.5 * 0.2)


def test_lattice_sums_over_all_segmentations():
    rng = np.random.default_rng(5)
    pieces = [b"a", b"b", b"ab", b"ba", b"aba", b"bbb", b"\x00"]
    p = rng.dirichlet(np.ones(len(pieces)))
    m = lattice_lm.Lattice(pieces, np.log(p))
    share = dict(zip(pieces, p, strict=True))

    def total(s):
        return 1.0 if not s else sum(v * total(s[len(k) :]) for k, v in share.items() if s.startswith(k))

    strings = [bytes(rng.choice([97, 98, 0], n).tolist()) for n in rng.integers(0, 13, 60)] + [b"ab" * 40, b"a" * 13, b"ax"]
    got = m.each(strings)
    for s, v in zip(strings, got, strict=True):
        assert math.isclose(v, m.forward(s), rel_tol=1e-9) or v == m.forward(s) == -math.inf
        assert len(s) > 30 or math.isclose(math.exp(v), total(s), rel_tol=1e-9, abs_tol=1e-300)


def test_lattice_scores_of_documents(spark):
    texts = {1: "aa ab aa", 2: "aa new", 3: "", 9: "AB\tzz" + " q" * 3, None: "aa zz"}
    docs = spark.createDataFrame([(i, t, 7) for i, t in texts.items()] + [(1, "aa ab aa", 7)], "doc_id long, text string, words long")
    rows = lattice_lm.score(docs, MULTI, public.PATTERN).collect()
    assert len(rows) == 6 and len({r["score"] for r in rows if r["doc_id"] == 1}) == 1
    learnt = [t.lower().split() for i, t in [*texts.items(), (1, texts[1])] if i is not None and zlib.crc32(str(i).encode()) % 7 != 2]
    words = Counter(w for own in learnt for w in own)
    n, ends = sum(words.values()), len(learnt)
    pieces = lattice_lm.load_pieces(MULTI)
    import tiktoken

    lib = tiktoken.Encoding("own", pat_str=public.PATTERN, mergeable_ranks={p: i for i, p in enumerate(pieces)}, special_tokens={})
    floor = 1 / (np.arange(len(pieces)) + 50.0)
    found = np.bincount([i for w in words for i in lib.encode_ordinary(" " + w)], minlength=len(pieces))
    m = lattice_lm.Lattice(pieces, np.log((found + floor) / (found.sum() + floor.sum())))
    share, end = n / (n + len(words) + 1), (ends + 1) / (n + ends + 2)
    for r in rows:
        own = texts[r["doc_id"]].lower().split()
        want = math.log10(end) + sum(math.log10((1 - end) * (share * words[w] / n + (1 - share) * math.exp(m.forward(b" " + w.encode())))) for w in own)
        assert math.isclose(r["score"], want, rel_tol=1e-9)
        assert r["held_out"] == (r["doc_id"] is None or zlib.crc32(str(r["doc_id"]).encode()) % 7 == 2)
    assert lattice_lm.score(docs.limit(0), MULTI, public.PATTERN).count() == 0


PAGE = "<html><body><nav>menu</nav><div class='ad'>buy</div><article><h1>Title &amp; more</h1><p>First\n  line<br>goes<p>Second <b>bold</b></article><div id=comments>no</div><footer>foot</footer></body></html>"


def test_wrappers(spark):
    rows = [(1, "http://a.org/1", PAGE), (2, "http://a.org/2", None), (3, None, "<p>plain<script>var x='<p>'</script> text"), *[(10 + i, "http://b.org/x", f"<div><div class=top>Same words</div><div class=mid><p>own text {i}</p></div></div>") for i in range(4)]]
    got = by_id(wrappers.main_text(spark.createDataFrame(rows, "page_id long, url string, html string")), "page_id")
    assert got[1]["text"] == "Title & more\nFirst line goes\nSecond bold" and got[2]["text"] == "" and got[3]["text"] == "plain text"
    assert got[11]["text"] == "own text 1" and got[11]["n_chars"] == 10


def test_packing(docs):
    from tokenizers import Tokenizer

    lib = Tokenizer.from_file(PLAIN)
    rows = packing.pack(docs, PLAIN, public.PATTERN, context=64, ranks_path=public.path("byte_bpe_50k.tiktoken")).collect()
    for i, t in enumerate(TEXTS):
        ids = np.array([*lib.encode(t or "", add_special_tokens=False).ids, 0], "<u4")
        at = 0
        for r in sorted((r for r in rows if r["doc_id"] == i * 3), key=lambda r: r["start"]):
            assert r["start"] == at and r["doc_tokens"] == len(ids) and r["ids_crc32"] == zlib.crc32(ids[at : at + r["length"]].tobytes())
            at += r["length"]
        assert at == len(ids)
    by_seq = {}
    for r in rows:
        by_seq.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for s in by_seq.values():
        at = 0
        for o, n in sorted(s):
            assert o == at
            at += n
        assert at <= 64 and at & (at - 1) == 0
    points = np.array([[i, j] for i in range(8) for j in range(8)])
    order = points[np.argsort(packing.hilbert(points, 3))]
    assert np.abs(np.diff(order, axis=0)).sum(axis=1).max() == 1


def test_quality(spark):
    good = [(i, f"The reader of part {i} went home and slept well after a long day of work in the green field {i}.\nNothing else happened to the reader {i} then, as all was quiet and {i} people were away for the night.", 1) for i in range(60)]
    bad = [(100 + i, " ".join(f"W{k * i}ORD!!" for k in range(40)), 0) for i in range(1, 40)]
    docs = spark.createDataFrame([(i, t) for i, t, _ in good + bad] + [(900, None), (901, "")], "doc_id long, text string")
    labels = spark.createDataFrame([(i, q, 0) for i, _, q in good[:40] + bad[:20]], "doc_id long, quality int, toxic int")
    for lab in (labels, labels.limit(0), labels.withColumn("doc_id", F.col("doc_id") + 5000), None):
        got = by_id(quality.classify(docs, lab))
        assert all(got[i]["kept"] for i, _, _ in good) and not any(got[i]["kept"] for i, _, _ in bad) and not got[900]["kept"]
    assert quality.classify(docs.limit(0), labels).count() == 0


def test_quality_scorer_learns_words_without_labels(spark):
    """Posteriors of the heuristics train the scorer: a text that no heuristic objects to is known by its words."""
    good = [(i, f"The reader of part {i} went home and slept well after a long day of work in the green field {i}.\nNothing else happened to the reader {i} then, as all was quiet and {i} people were away for the night.") for i in range(120)]
    bad = [(200 + i, " ".join(f"zorblat{chr(97 + (k * i) % 26)}!! quimmer!!" for k in range(1, 30))) for i in range(1, 60)]
    quiet = (900, " ".join(f"zorblat{chr(97 + k % 26)} quimmer" for k in range(3)))
    docs = spark.createDataFrame([*good, *bad, quiet], "doc_id long, text string")
    got = by_id(quality.classify(docs))
    assert all(got[i]["kept"] for i, _ in good) and not any(got[i]["kept"] for i, _ in bad)
    assert "1" not in "".join(map(str, quality.junk_votes(*quality.features(quiet[1])[1:])))
    assert got[900]["p_good"] < min(got[i]["p_good"] for i, _ in good)
    shared = spark.createDataFrame([(7, t) for _, t in good + bad], "doc_id long, text string")
    assert quality.classify(shared).count() == len(good) + len(bad)

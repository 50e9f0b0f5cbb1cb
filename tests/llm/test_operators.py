"""The corpus operators against brute force, with nulls, empty and long texts, ties, repeated rows, empty tables and
clashing columns."""

from __future__ import annotations

import base64
import hashlib
import os
import random
import re
import subprocess
import sys
import zlib
from pathlib import Path
from unittest.mock import MagicMock

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from planar.llm import byte_bpe, exact_dedup, html_text, language_id, mixing, pii, quality_rules, simhash_dedup, substring_dedup, suffix_array, toxicity
from planar.llm.components import components

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, h string, t string, key string, fp long, size long, shared string, spans string, ids string, host string"


def table(spark, rows):
    """rows of (doc_id, text[, lang, source]), with columns whose names the operators use inside."""
    full = [(*r, *("en", "s0")[len(r) - 2 :], 1, "h", "t", "k", 7, 8, "x", "y", "z", "w") if len(r) < 4 else (*r, 1, "h", "t", "k", 7, 8, "x", "y", "z", "w") for r in rows]
    return spark.createDataFrame(full, SCHEMA)


def prose(draw, n, syllables="an ber co do en fi ga he in jo ka lo mi no".split()):
    return " ".join("".join(draw.choices(syllables, k=draw.randint(1, 3))) for _ in range(n))


@pytest.fixture(scope="module")
def corpus():
    draw = random.Random(4)
    base = [prose(draw, draw.randint(5, 80)) for _ in range(30)]
    passage = prose(draw, 25)
    rows = [(i, t) for i, t in enumerate(base)]
    rows += [(40 + i, base[i % 3] + (" " if i % 2 else "\n") * (i % 4) ) for i in range(8)]
    rows += [(60 + i, prose(draw, 10) + " " + passage + " " + prose(draw, 8)) for i in range(6)]
    rows += [(80, None), (81, ""), (82, " \n\t "), (83, prose(draw, 4000)), (84, "a b"), (85, "x " * 300), (86, "# $ % & line\nline\nline two\n\nline"), (87, "héllo wörld — 漢字 it's 12"), (2, base[2]), (70, "café " * 40)]
    return rows


def frame_of(df):
    return [r.asDict() for r in df.collect()]


def test_exact_dedup(spark, corpus):
    norm = lambda t: re.sub(r"[\x20\x09-\x0D]+", " ", t or "")
    for hash_of in (exact_dedup.content_hash, lambda t: F.length(t).cast("string")):  # the second one collides
        got = sorted((r["doc_id"], r["keep_id"], r["group_size"], r["kept"], r["text_sha256"]) for r in frame_of(exact_dedup.exact_groups(table(spark, corpus), hash_of)))
        groups: dict[str, list[int]] = {}
        for i, t in corpus:
            groups.setdefault(norm(t), []).append(i)
        want = sorted((i, min(groups[norm(t)]), len(groups[norm(t)]), i == min(groups[norm(t)]), hashlib.sha256(norm(t).encode()).hexdigest()) for i, t in corpus)
        assert got == want
    kept = exact_dedup.drop_copies(table(spark, corpus))
    assert kept.columns == table(spark, corpus).columns and {r["doc_id"] for r in frame_of(kept)} == {min(g) for g in groups.values()}
    nameless = frame_of(exact_dedup.exact_groups(table(spark, [(None, "a"), (None, "a"), (3, "b"), (None, "b")])))
    assert sorted((str(r["doc_id"]), r["kept"]) for r in nameless) == [("3", True), ("None", False), ("None", True), ("None", True)]


def _repeated(words):
    windows = [tuple(words[i : i + 5]) for i in range(len(words) - 4)]
    hit = {j for i, w in enumerate(windows) if windows.count(w) > 1 for j in range(i, i + 5)}
    return len(hit)


def test_quality_rules(spark, corpus):
    rows = [r for r in corpus if len(r[1] or "") < 3000] + [(200 + i, "bad " * 20 + "* & * & $ %", "en", "bad") for i in range(30)] + [(300, prose(random.Random(3), 60), "en", "bad"), (301, "## " * 3 + prose(random.Random(5), 12) + " ##|##|##|##|##|##|##|##", "en", "bad"), (302, "words", None, None)]
    got = {r["doc_id"]: r for r in frame_of(quality_rules.quality(table(spark, rows)))}
    for i, t, *_ in rows:
        words = re.findall(r"[^\x20\x09-\x0D]+", t or "")
        lines = [x for x in (t or "").split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
        n = _repeated(words)
        want = (len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", t or "")), len(lines) - len(set(lines)), n, len(words) < 10 or 100 * n > 20 * len(words))
        r = got[i]
        assert (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"], r["base_failed"]) == want
        assert not (r["base_failed"] and r["kept"])
    assert got[300]["kept"] and not got[301]["kept"] and not got[301]["base_failed"] and got[0]["kept"]
    long = quality_rules.quality(table(spark, [(1, "a b c d e f " * 20_000)])).first()
    assert long["n_repeat_words"] == long["n_words"] == 120_000


def test_mixing(spark):
    draw = random.Random(2)
    rows = [(i, prose(draw, draw.randint(0, 40)), "en", draw.choice(["a", "a", "a", "b", "c", "d", None])) for i in range(400)] + [(401, None, "en", "a"), (402, "", "en", "zero")]
    got = frame_of(mixing.mix(table(spark, rows)))
    assert sorted(map(str, got)) == sorted(map(str, frame_of(mixing.mix(table(spark, rows[::-1])))))
    source = {i: s for i, _, _, s in rows}
    by: dict = {}
    for r in got:
        s = by.setdefault(source[r["doc_id"]], [0, 0, r["target"], 0])
        s[0] += r["size"]
        s[1] += r["taken"]
        s[3] = max(s[3], r["size"])
        assert r["taken"] <= 3 * r["size"] and r["taken"] == r["copies"] * r["size"]
    # targets: water level by the definition
    order = sorted((x for x in by if x is not None)) + [None]
    weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(order)}
    total, capped = sum(v[0] for v in by.values()), {}
    while True:
        free = [s for s in order if s not in capped]
        left = total - sum(capped.values())
        share = {s: left * weight[s] / sum(weight[x] for x in free) for s in free}
        over = [s for s in free if share[s] > 3 * by[s][0]]
        if not over:
            break
        capped |= {s: 3 * by[s][0] for s in over}
    want = capped | share
    for s, (_, taken, target, most) in by.items():
        assert target == pytest.approx(want[s]) and abs(taken - target) <= most
    copies = {r["doc_id"]: r["copies"] for r in got}
    applied = mixing.apply_mix(table(spark, rows))
    assert applied.columns == table(spark, rows).columns
    assert {r["doc_id"]: r["n"] for r in frame_of(applied.groupBy("doc_id").agg(F.count("*").alias("n")))} == {i: c for i, c in copies.items() if c}


def test_mixing_draws_by_size(spark):
    """Inclusion is unequal: in proportion to the words, and certain where that would exceed one."""
    rows = [(i, "w " * (5 if i % 2 else 20), "en", "a") for i in range(4000)] + [(5000 + i, "w " * 10_000, "en", "a") for i in range(2)]
    rows += [(6000 + i, "w " * 385, "en", "b") for i in range(200)] + [(None, "w " * n, "en", "a") for n in (3, 3, 40)]
    got = frame_of(mixing.mix(table(spark, rows)))
    assert len(got) == len(rows)
    sizes = {r["size"]: r for r in got if r["source_size"] == 70_046}
    rate = sizes[5]["target"] / 70_046
    missing = sizes[5]["target"] - int(rate) * 70_046
    # by hand: the two giants are certain if a proportional share would give them more than one
    weigh = {n: c for n, c in ((5, 2000), (20, 2000), (10_000, 2), (3, 2), (40, 1))}
    factor, certain = missing / sum(n * n * c for n, c in weigh.items()), set()
    while any(factor * n > 1 for n in weigh if n not in certain):
        certain |= {n for n in weigh if factor * n > 1}
        factor = (missing - sum(n * weigh[n] for n in certain)) / sum(n * n * c for n, c in weigh.items() if n not in certain)
    copies = lambda n: [r["copies"] for r in got if r["size"] == n and r["source_size"] == 70_046]
    assert certain == {10_000}
    for n in (5, 20, 10_000):
        assert np.mean(copies(n)) == pytest.approx(int(rate) + min(1.0, factor * n), abs=0.05)
    assert np.mean(copies(20)) > np.mean(copies(5)) + 0.1
    applied = frame_of(mixing.apply_mix(table(spark, rows)))
    assert len(applied) == sum(r["copies"] for r in got)  # rows without an id among them
    assert mixing.mix(table(spark, [])).count() == 0 and mixing.apply_mix(table(spark, [])).count() == 0


def test_simhash(spark, corpus):
    import xxhash

    def reference(text):
        words = re.findall(rb"[^\x20\x09-\x0D]+", re.sub(rb"[A-Z]", lambda m: m[0].lower(), (text or "").encode()))
        shingles = [b" ".join(words[i : i + 4]) for i in range(len(words) - 3)] or ([b" ".join(words)] if words else [])
        hashes = [xxhash.xxh64_intdigest(x, 42) for x in shingles]
        return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))

    draw = random.Random(6)
    near = [(500 + i, corpus[3][1] + " " + prose(draw, 1)) for i in range(20)]
    rows = [*corpus, *near]
    prints = {i: reference(t) for i, t in rows}
    ids = sorted(prints)
    parent = {i: i for i in ids}

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for a in ids:
        for b in ids:
            if (prints[a] ^ prints[b]).bit_count() <= 4:
                x, y = sorted((root(a), root(b)))
                parent[y] = x
    got = frame_of(simhash_dedup.near_groups(table(spark, rows)))
    assert len(got) == len(rows)
    for r in got:
        assert r["fingerprint"] == f"{prints[r['doc_id']]:016x}" and r["component_id"] == root(r["doc_id"])
    kept = {r["doc_id"] for r in frame_of(simhash_dedup.drop_near_copies(table(spark, rows)))}
    assert kept == {root(i) for i in ids}


def test_ball_links_find_all_within_four():
    """Every pair up to four bits apart meets in some part; none farther apart is linked."""
    import pandas as pd

    draw = random.Random(9)
    base = [draw.getrandbits(64) for _ in range(40)]
    pairs = [(x, x ^ sum(1 << b for b in draw.sample(range(64), d))) for x in base for d in range(6)]
    links = simhash_dedup._links_of(10)
    masks = simhash_dedup._flips(10, 2)
    for room in (2_000_000, 500):
        simhash_dedup.ROOM, old = room, simhash_dedup.ROOM
        for x, y in pairs[:60]:
            found = False
            for m in masks.tolist():
                part = (x >> 54) ^ m
                own = [v for v in {x, y} if ((v >> 54) ^ part).bit_count() <= 2]
                frame = pd.DataFrame({"fp": np.array(own, np.uint64).view(np.int64), "part": part})
                found |= len(links(frame)) > 0
            assert found == (0 < (x ^ y).bit_count() <= 4)
        simhash_dedup.ROOM = old


def test_components(spark):
    edges = [(i, i + 1) for i in range(30)] + [(100, 101), (5, 5), (101, 102), (100, 102), (7, 3)]
    got = {r["node"]: r["component"] for r in frame_of(components(spark.createDataFrame(edges, "a long, b long")))}
    assert got == {**{i: 0 for i in range(31)}, 100: 100, 101: 100, 102: 100}
    assert components(spark.createDataFrame([], "a long, b long")).count() == 0


def _bpe():
    from planar import _tokenizer_assets as P
    import tiktoken

    path = P.path("byte_bpe_multi_50k.tiktoken")
    with open(path, "rb") as lines:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
    return path, tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})


def test_bpe(spark, corpus):
    path, encoding = _bpe()
    draw = random.Random(1)
    alphabet = "aabsstremvdl'''  \n\t\r é9½٣!.,-#한字\x1c\x85🙂"
    rows = [*corpus, *((1000 + i, "".join(draw.choices(alphabet, k=draw.randint(0, 40)))) for i in range(500)), (1600, "ab" * 2000), (1601, " " * 300 + "x"), (1602, "'s"), (1603, " 's'll")]
    got = frame_of(byte_bpe.encode(table(spark, rows).drop("ids"), path))
    texts = dict(rows)
    for r in got:
        assert r["ids"] == encoding.encode_ordinary(texts[r["doc_id"]] or "") and r["token_count"] == len(r["ids"]) and r["key"] == "k"
    for r in frame_of(byte_bpe.encode(table(spark, rows), path, digests=True)):
        ids = np.array(encoding.encode_ordinary(texts[r["doc_id"]] or ""), "<u4").tobytes()
        assert (r["n_tokens"], r["ids_sha256"], r["decoded_sha256"]) == (len(ids) // 4, hashlib.sha256(ids).hexdigest(), hashlib.sha256((texts[r["doc_id"]] or "").encode()).hexdigest())
    back = frame_of(byte_bpe.decode(byte_bpe.encode(table(spark, rows), path), path))
    assert all(bytes(r["decoded"]).decode() == (texts[r["doc_id"]] or "") for r in back)


def test_bpe_cache_may_overflow():
    path, encoding = _bpe()
    small = byte_bpe.ByteBpe(path, cache=5)
    texts = [prose(random.Random(i), 30) for i in range(20)]
    for t in texts:
        assert np.frombuffer(small.encode([t.encode()], byte_bpe.code_point_classes())[0], "<u4").tolist() == encoding.encode_ordinary(t)


def _bpe_work(path):
    """The function that encode() gives to the workers."""
    docs = MagicMock()
    docs.drop.return_value = docs
    byte_bpe.encode(docs, path)
    return docs.mapInArrow.call_args.args[0]


def test_bpe_takes_a_batch_in_groups(monkeypatch):
    path, encoding = _bpe()
    monkeypatch.setattr(byte_bpe, "BATCH_BYTES", 400)
    draw = random.Random(6)
    texts = [None, "", *[prose(draw, 30) for _ in range(12)], None, "héllo 漢字 it's", prose(draw, 300), ""]
    batches = [pa.record_batch({"doc_id": list(range(len(some))), "text": pa.array(some, pa.string())}) for some in (texts, [], texts[3:])]
    got = list(_bpe_work(path)(iter(batches)))
    assert [i for b in got for i in b.column("ids").to_pylist()] == [encoding.encode_ordinary(t or "") for t in texts + texts[3:]]
    assert [i for b in got for i in b.column("doc_id").to_pylist()] == [*range(len(texts)), *range(len(texts) - 3)]
    assert all(b.num_rows == 1 or sum(len(t or "") for t in b.column("text").to_pylist()) <= 400 for b in got) and len(got) > 6
    assert byte_bpe.tokenizer(path).known.keys() == byte_bpe.tokenizer(path).ranks.keys()
    part = _bpe_work(path)(iter(batches))
    next(part)
    part.close()  # a limit above it ends a task early
    assert byte_bpe.tokenizer(path).known.keys() == byte_bpe.tokenizer(path).ranks.keys()


@pytest.mark.skipif(not os.path.exists("/proc/self/smaps_rollup"), reason="memory is read from Linux's /proc")
def test_bpe_idle_worker_is_small():
    """Spark keeps a worker after its task; what it holds then counts for every stage that follows."""
    code = """
import random, re
import pyarrow as pa
from planar.llm import byte_bpe
from tests.llm.test_operators import _bpe, _bpe_work

def held():
    return sum(map(int, re.findall(r"Pss_(?:Anon|Shmem):\\s+(\\d+)", open("/proc/self/smaps_rollup").read()))) / 1024

work, draw = _bpe_work(_bpe()[0]), random.Random(1)
texts = [" ".join("".join(draw.choices("abcdefghijklmnop", k=8)) for _ in range(230)) for _ in range(4000)]
batch = pa.record_batch({"doc_id": list(range(4000)), "text": texts})
before = held()
rows = sum(x.num_rows for x in work(iter([batch])))
print(rows, held() - before)
"""
    said = subprocess.run([sys.executable, "-c", code], capture_output=True, text=True, cwd=Path(__file__).parents[2], timeout=300)
    assert not said.returncode, said.stderr
    rows, more = said.stdout.split()
    assert rows == "4000" and float(more) < 130, more


def test_suffix_array():
    draw = random.Random(3)
    for trial in range(150):
        n, symbols = draw.randint(1, 200), draw.choice([1, 2, 3, 26, 256])
        text = bytes(draw.randrange(symbols) for _ in range(n)) * draw.choice([1, 1, 3])
        data = np.frombuffer(text, np.uint8)
        order = suffix_array.suffix_array(data)
        want = sorted(range(len(text)), key=lambda i: text[i:])
        assert order.tolist() == want
        shared = suffix_array.permuted_prefixes(data, order)
        widths, suffix_array.WIDE = suffix_array.WIDE, 1
        assert suffix_array.suffix_array(data).tolist() == want  # every level suffix by suffix
        suffix_array.WIDE = widths
        for a, b in zip(want, want[1:]):
            k = 0
            while max(a, b) + k < len(text) and text[a + k] == text[b + k]:
                k += 1
            assert shared[b] == k


def test_substring_dedup(spark, corpus):
    rows = [*corpus, (90, "y" * 49), (91, "y" * 50), (92, "y" * 120), (93, corpus[5][1][:60]), (94, "ü" * 40), (95, "ü" * 30), (None, corpus[5][1])]
    rows = [r for r in rows if r != corpus[-2]]  # one row per id here
    got = {r["doc_id"]: r for r in frame_of(substring_dedup.remove_repeats(table(spark, rows)))}
    seen: set[bytes] = set()
    for i, t in sorted((r for r in rows if r[0] is not None), key=lambda r: r[0]):
        data = (t or "").encode()
        gone, own = bytearray(len(data)), set()
        for j in range(len(data) - 49):
            w = data[j : j + 50]
            own.add(w)
            if w in seen:
                gone[j : j + 50] = b"\1" * 50
        seen |= own
        kept = bytes(c for c, x in zip(data, gone) if not x)
        r = got[i]
        assert (r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) == (len(data), sum(gone), len([x for x in bytes(gone).split(b"\0") if x]), hashlib.sha256(kept).hexdigest()), i
    assert got[None]["n_removed"] == 0


def test_substring_dedup_in_parts(monkeypatch, corpus):
    """Long texts cut into parts, and equal pieces settled before they travel, lose what brute force says."""
    import pandas as pd
    import pyarrow as pa

    rows = sorted({i: (t or "").encode() for i, t in corpus if i != 83}.items()) + [(200 + i, ("n%d " % i + corpus[3][1] * 4).encode()) for i in range(5)]
    for bits, room in ((4, 400), (4, 100_000), (24, 100_000), (31, 400)):
        monkeypatch.setattr(substring_dedup, "BATCH_BYTES", room)
        ids, texts = [i for i, _ in rows], [t for _, t in rows]
        batch = pa.RecordBatch.from_arrays([pa.array(ids), pa.array(texts, pa.binary())], names=["doc_id", "text"])
        sent = pd.DataFrame([x for b in substring_dedup._anchors(bits)([batch]) for x in b.to_pylist()])
        known = pd.concat([substring_dedup._shared(bits)(f) for _, f in sent.groupby("shard")]).groupby("doc_id")["key"].agg(list)
        here = [k for k, i in enumerate(ids) if i in known.index]
        batch = pa.RecordBatch.from_arrays([pa.array([ids[k] for k in here]), pa.array([texts[k] for k in here], pa.binary()), pa.array([known[ids[k]] for k in here], pa.list_(pa.int64()))], names=["doc_id", "text", "shared"])
        pieces = pd.DataFrame([x for b in substring_dedup._pieces(bits)([batch]) for x in b.to_pylist()])
        assert (sent["shard"] < 0).any() and (room == 400 or (pieces["shard"] < 0).any())
        gone = {i: bytearray(len(t)) for i, t in rows}
        for _, f in pieces.groupby("shard"):
            for r in substring_dedup._shard_repeats(f).itertuples():
                gone[r.doc_id][r.start : r.end] = b"\1" * (r.end - r.start)
        seen: set[bytes] = set()
        for i, data in rows:
            want, own = bytearray(len(data)), set()
            for j in range(len(data) - 49):
                own.add(w := data[j : j + 50])
                if w in seen:
                    want[j : j + 50] = b"\1" * 50
            seen |= own
            assert gone[i] == want, (bits, i)


def test_substring_dedup_stretches(monkeypatch):
    """Every window of 50 bytes lies in one stretch, equal windows have equal anchors, wherever a block of hashes ends.
    What is held beside the text stays small, and a text that repeats itself is no piece for each of its windows."""
    import tracemalloc

    draw = random.Random(8)
    for cached in (60, 301, 1 << 15):
        monkeypatch.setattr(substring_dedup, "CACHED", cached, raising=False)
        for _ in range(40):
            letters = draw.choice([1, 2, 4, 256])
            texts = [bytes(draw.randrange(letters) for _ in range(draw.choice([0, 10, 49, 50, 51, 99, 700]))) for _ in range(draw.randrange(9))]
            anchors: dict[bytes, int] = {}
            seen = []
            for text, anchor, first, windows in zip(*(x.tolist() for x in substring_dedup.stretches(texts))):
                assert 1 <= windows <= 27
                seen += [(text, i) for i in range(first, first + windows)]
                assert all(anchors.setdefault(texts[text][i : i + 50], anchor) == anchor for i in range(first, first + windows))
            assert sorted(seen) == [(k, i) for k, t in enumerate(texts) for i in range(len(t) - 49)]
    assert len(substring_dedup.stretches([b"y" * 2000, b"yz" * 1000])[0]) < 200
    texts = [draw.randbytes(2000) for _ in range(500)]
    tracemalloc.start()
    substring_dedup.stretches(texts)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 40 * 1_000_000, peak


def test_substring_dedup_digests():
    """United ranges cut from texts, against one mark for each byte."""
    import pyarrow as pa

    draw = random.Random(9)
    texts = [None if i % 9 == 4 else "".join(draw.choices("abü", k=draw.choice([0, 60, 900]))) for i in range(120)]
    spans = [None if i % 5 == 0 else [{"start": (a := draw.randrange(900)), "end": a + draw.randrange(50, 90)} for _ in range(draw.choice([0, 1, 12]))] for i in range(120)]
    batch = pa.RecordBatch.from_arrays([pa.array(range(120)), pa.array(texts), pa.array(spans, pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32())])))], names=["doc_id", "text", "spans"])
    got = [r for part in (batch.slice(0, 0), batch.slice(0, 50), batch.slice(50)) for b in substring_dedup._digests(iter([part])) for r in b.to_pylist()]
    for i, (text, ranges) in enumerate(zip(texts, spans)):
        data = (text or "").encode()
        gone = bytearray(len(data))
        for r in ranges or ():
            gone[r["start"] : r["end"]] = b"\1" * len(gone[r["start"] : r["end"]])
        kept = bytes(c for c, x in zip(data, gone) if not x)
        assert got[i] == {"doc_id": i, "n_bytes": len(data), "n_removed": sum(gone), "n_spans": len([x for x in bytes(gone).split(b"\0") if x]), "kept_sha256": hashlib.sha256(kept).hexdigest()}


def test_substring_dedup_refuses_other_ids(spark):
    with pytest.raises(TypeError):
        substring_dedup.remove_repeats(spark.createDataFrame([("a", "b")], "doc_id string, text string"))


def test_pii(spark):
    draw = random.Random(7)
    pieces = ["a.b@c.de", "x@y", "@", "1.2.3.4", "256.1.1.1", "1.2.3.4.5.6.7.8", "4111 1111 1111 1111", "4111-1111-1111-1112", "+1 (555) 555-0101", "+49 30 1234567", "+1", "12", "9" * 30, "word", "b@c.d@e.f", "\n", "00.0001.2.3", "é"]
    patterns = [r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", r"[0-9]([\x20-]?[0-9])+", r"\+[0-9][\x20().0-9-]+[0-9]"]

    def luhn(d):
        return sum(sum(divmod(int(c) * (1 + i % 2), 10)) for i, c in enumerate(reversed(d))) % 10 == 0

    def passes(kind, m):
        d = re.sub("[^0-9]", "", m)
        return (True, kind == 1 and all(int(p) <= 255 for p in m.split(".")), 12 <= len(d) <= 19 and luhn(d), 9 <= len(d) <= 15)[kind]

    rows = [(i, draw.choice(["", " "]).join(draw.choices(pieces, k=draw.randint(0, 9)))) for i in range(500)] + [(900, None), (901, "1" * 5000), (902, "a" * 20_000)]
    for r in frame_of(pii.find(table(spark, rows))):
        text = dict(rows)[r["doc_id"]] or ""
        spans = sorted((m.start(), k, m.end()) for k, p in enumerate(patterns) for m in re.finditer(p, text) if passes(k, m[0]))
        listed = ",".join(f"{pii.KINDS[k]}:{s}:{e}" for s, k, e in spans)
        assert r["base_sha256"] == hashlib.sha256(listed.encode()).hexdigest()
        assert [r[f"n_{k}"] for k in pii.KINDS] == [sum(x[1] == k for x in spans) for k in range(4)]
        assert set(filter(None, listed.split(","))) <= set(r["spans"].split(","))
    words, labels = zip(*pii.labelled_table(150, 99))
    found = np.concatenate(pii.trained().decode(list(words)))
    gold = np.concatenate([np.array(x) for x in labels])
    assert (found == gold).mean() > 0.98
    decoder = pii.Decoder(pii.trained())
    texts = ["write to anna.berg [at] mail [dot] com please", "mail anna at mail dot com", "we met at noon and the dot was red", ""]
    assert pii.added_spans(texts, [[]] * 4, decoder) == [[(9, 0, 38)], [(5, 0, 25)], [], []]
    assert pii._apart([(0, 0, 5), (7, 1, 9), (9, 2, 12)], [(2, 3), (4, 8)]) == [(9, 2, 12)]


def test_pii_reads_every_word(monkeypatch):
    """Scores of the decoder are those of the field; the best labels are those of all paths tried; parts change nothing."""
    from itertools import product

    field, draw = pii.trained(), random.Random(2)
    decoder = pii.Decoder(field)
    texts = [words for words, _ in pii.labelled_table(120, 5)] + [["Ünïcode", "ж" * 50, "a" * 3000, "12"], ["4" * 3000]]
    lengths = np.array([len(t) for t in texts])
    own = decoder.scores([w for t in texts for w in t], np.cumsum(lengths) - lengths, lengths)
    assert np.allclose(own, field._scores(*field._cells(texts), sum(lengths)), atol=1e-4)
    for words in (["anna", "at", "mail"], ["(212)", "555-0101"], ["[", "at", "]"]):
        scores = field._scores(*field._cells([words]), len(words))
        value = lambda path: decoder.start[path[0]] + sum(scores[i, y] for i, y in enumerate(path)) + sum(decoder.move[a, b] for a, b in zip(path, path[1:]))  # noqa: B023, E731
        best = max(product(range(len(pii.LABELS)), repeat=len(words)), key=value)
        assert decoder.decode([words])[0].tolist() == list(best)
    draws = np.random.default_rng(0)
    scores, move = draws.normal(size=(2, 3, 4)), draws.normal(size=(4, 4))
    node, edge = pii._marginals(scores, move)
    paths = np.array(list(product(range(4), repeat=3)))
    for text in range(2):
        weigh = np.exp(scores[text][np.arange(3), paths].sum(axis=1) + move[paths[:, :-1], paths[:, 1:]].sum(axis=1))
        weigh /= weigh.sum()
        assert np.allclose(node[text], [[weigh[paths[:, t] == y].sum() for y in range(4)] for t in range(3)])
        edge -= [[sum(weigh[(paths[:, t] == a) & (paths[:, t + 1] == b)].sum() for t in range(2)) for b in range(4)] for a in range(4)]
    assert np.allclose(edge, 0)
    long = [w for _ in range(30) for w in draw.choice(texts)]
    whole = decoder.decode([long, texts[0]])
    monkeypatch.setattr(pii, "LONG", 8)
    assert all((a == b).all() for a, b in zip(whole, decoder.decode([long, texts[0]])))
    monkeypatch.setattr(pii, "BATCH_WORDS", 10)
    assert [x.tolist() for x in pii.Decoder(field).decode([*texts, []])] == [x.tolist() for x in [*decoder.decode(texts), np.empty(0)]]


def test_language(spark):
    syllables = {"aa": "ka lo mi na".split(), "bb": "sch ung ber en".split(), "cc": "eau tion ré ch".split()}
    draw = random.Random(5)
    rows = [(i, prose(draw, 12, syllables[lang]), lang) for i in range(300) for lang in [draw.choice(list(syllables))]] + [(900, None, "aa"), (901, "12 34", "aa"), (902, "", None), (903, "kalomi", None)]
    got = {r["doc_id"]: r for r in frame_of(language_id.identify(table(spark, [(*r, "s") for r in rows])))}
    assert all(got[i]["lang_pred"] == "und" for i in (900, 901, 902)) and got[903]["lang_pred"] == "aa"
    held = [(i, lang) for i, _, lang in rows[:300] if zlib.crc32(str(i).encode()) % 4 == 2]
    assert held and all(got[i]["held_out"] for i, _ in held) and np.mean([got[i]["lang_pred"] == lang for i, lang in held]) > 0.98
    assert all(0 <= r["score"] <= 1 for r in got.values())
    assert language_id.identify(table(spark, [])).count() == 0
    assert language_id.identify(table(spark, [(1, "abc", None, None)])).first()["lang_pred"] == "und"


def test_ppm_against_plain_python(monkeypatch):
    """Code lengths by dictionaries: contexts from long to short, an escape for each that does not know the byte."""
    from collections import Counter
    from math import log2

    draw = random.Random(1)
    texts = {lang: [prose(draw, draw.randint(1, 30), s).encode() for _ in range(6)] for lang, s in (("x", ["ka", "lo"]), ("y", ["é", "sch", "漢"]))}
    texts["x"].append(b"")

    def reference(trained: list[bytes], text: bytes) -> float:
        counts: list[Counter] = [Counter() for _ in range(5)]
        for t in trained:
            padded = b"    " + t
            for i in range(4, len(padded)):
                for k in range(5):
                    counts[k][padded[i - k : i + 1]] += 1
        bits, padded = 0.0, b"    " + text
        for i in range(4, len(padded)):
            for k in range(4, -1, -1):
                after = [n for gram, n in counts[k].items() if gram[:-1] == padded[i - k : i]]
                if n := counts[k][padded[i - k : i + 1]]:
                    bits -= log2(n / (sum(after) + len(after)))
                    break
                if after:
                    bits -= log2(len(after) / (sum(after) + len(after)))
            else:
                bits += 8
        return bits

    asked = [b"", b"kalo", b"zz\xff", "éschka 漢".encode(), *texts["y"][:2], b"kalokalo " * 40]
    want = [[reference(texts[lang], t) for lang in "xy"] for t in asked]
    for room in (4_000_000, 7):
        monkeypatch.setattr(language_id, "BATCH_BYTES", room)
        model = language_id.Ppm({lang: language_id.gram_counts(t) for lang, t in texts.items()})
        assert np.allclose(model.code_lengths(asked), want, atol=1e-2, rtol=1e-4)


def test_language_edges(spark):
    marks = ["\u00b2", "\u00bd", "\u2460", "\u2167", "12 _ -", " "]  # digits and numerals of all kinds, no letters
    rows = [(i, t, "aa", "s") for i, t in enumerate(marks)]
    rows += [(100 + i, "kalo mina " * (5000 if i % 2 else 3), "aa", "s") for i in range(8)] + [(200 + i, "schung ber " * 4000, "bb", "s") for i in range(8)] + [(300, "schung", None, "s")] * 2
    got = frame_of(language_id.identify(table(spark, rows)))
    by = {r["doc_id"]: r for r in got}
    assert all(by[i]["lang_pred"] == "und" and by[i]["score"] == 0 for i in range(len(marks)))
    # texts of tens of thousands of characters teach their language too, and repeated rows agree
    assert by[300]["lang_pred"] == "bb" and len({str(r) for r in got if r["doc_id"] == 300}) == 1 and len(got) == len(rows)


def test_toxicity_risk():
    """The risk by its definition and its gradient by differences."""
    draw = np.random.default_rng(3)
    names = {w: i for i, w in enumerate("abcdef")}
    make = lambda n: toxicity.Rows([{w for w in names if draw.random() < 0.4} for _ in range(n)], names)
    positives, others, prior = make(7), make(20), 0.3
    theta = draw.normal(size=7)

    def plain(theta):
        sums = [[theta[-1] + sum(theta[c] for c, r in zip(rows.columns, rows.rows) if r == i) for i in range(rows.n)] for rows in (positives, others)]
        loss = lambda zs, sign: np.mean([np.log1p(np.exp(-sign * z)) for z in zs])
        return prior * loss(sums[0], 1), loss(sums[1], -1) - prior * loss(sums[0], -1)

    positive, negative, of_positive, of_negative = toxicity.risk(theta, positives, others, prior)
    assert np.allclose((positive, negative), plain(theta))
    for i in range(7):
        step = np.eye(7)[i] * 1e-5
        up, down = plain(theta + step), plain(theta - step)
        assert np.allclose((of_positive[i], of_negative[i]), (np.array(up) - np.array(down)) / 2e-5, atol=1e-6)


def test_toxicity_edges(spark):
    assert toxicity.words("Ab 漢字文 ab เด็ก") >= {"ab", "漢字文", "漢字", "字文"}
    labels = spark.createDataFrame([(i, i % 2) for i in range(400)], "doc_id long, toxic int")
    assert toxicity.score(table(spark, []), labels).count() == 0
    assert toxicity.score(table(spark, [(1, "a")]), labels.where("false")).first()["predicted"] == 0
    draw = random.Random(4)
    rows = [(i, ("山川田" if i % 2 else "花鳥風") + "".join(draw.choices("一二三四五六七八九十", k=40)) + " " + prose(draw, 6000 if i % 40 < 2 else 5)) for i in range(400)]
    got = frame_of(toxicity.score(table(spark, [*rows, rows[0], rows[0]]), labels))
    held = [r for r in got if r["held_out"]]
    assert np.mean([r["predicted"] == r["doc_id"] % 2 for r in held]) > 0.9 and len({r["score"] for r in got if r["doc_id"] == 0}) == 1


def test_toxicity(spark):
    draw = random.Random(3)
    bad = ["grub", "snide", "vile"]
    rows, labels = [], []
    for i in range(900):
        toxic = draw.random() < 0.15
        words = prose(draw, 20).split()
        if toxic:
            for _ in range(3):
                words.insert(draw.randint(0, 20), draw.choice(bad))
        rows.append((i, " ".join(words)))
        labels.append((i, int(toxic)))
    rows += [(2000, None), (2001, "")]
    named = spark.createDataFrame([*labels, (1, None), (None, 1)], "doc_id long, toxic int")
    got = {r["doc_id"]: r for r in frame_of(toxicity.score(table(spark, rows), named))}
    held = [(i, y) for i, y in labels if zlib.crc32(str(i).encode()) % 5 == 0]
    assert all(got[i]["held_out"] for i, _ in held) and np.mean([got[i]["predicted"] == y for i, y in held]) > 0.97
    assert got[2000]["score"] == got[2001]["score"] < 0.5
    none = toxicity.score(table(spark, rows[:5]), named.where("toxic = 5"))
    assert {r["predicted"] for r in frame_of(none)} == {0}


def test_html(spark):
    page = (
        "<!DOCTYPE html><html><head><title>T</title><style>p{}</style><script>var t='</p>';</script></head><body><nav><ul><li><a href='/a'>Home</a></li><li><a href='/b'>News</a></li></ul></nav>"
        "<div class='ad'>Buy now cheap.</div><article><h1>A title &amp; more</h1><p>First   para\n with <b>bold</b> text, and enough of it.</p><p>Second&nbsp;one. It goes on for a while.</p><p>The third one ends it.</p></article>"
        "<div class='comments'><p>Great post!</p></div><form><label>Mail</label><button>Send</button></form><footer>&copy; me</footer></body></html>"
    )
    want = "A title & more\nFirst para with bold text, and enough of it.\nSecond one. It goes on for a while.\nThe third one ends it."
    pages = spark.createDataFrame([(1, "u", page, "x"), (2, None, None, "x"), (3, "", "", "x"), (1, "u", page, "x"), (4, "v", "<p", "x"), (5, "w", page[: page.index("</article>") - 8], "x")], "page_id long, url string, html string, text string")
    got = frame_of(html_text.main_text(pages))
    by = {r["page_id"]: r for r in got}
    assert len(got) == 6 and by[1]["text"] == want and by[1]["n_chars"] == len(want)
    assert by[2]["text"] == by[3]["text"] == by[4]["text"] == "" and by[5]["text"].startswith("A title & more\nFirst para")
    x, y = html_text.training_nodes(100, 77)
    assert ((html_text.trained().margin(x) > 0) == (y > 0)).mean() > 0.98


def test_html_leaves_no_markup(spark):
    """Open quotes, cut tags, bogus comments and character references."""
    article = "<article><h1>T</h1>{}<p>The end of it, and enough words to be sure.</p></article>"
    cases = {
        '<p class="x>First one here. It goes on.</p><p>Second, that follows.</p>': ["First one here. It goes on.", "Second, that follows."],
        "<p title='it>First one here.</p></ x><p>Second, that follows.</p>": ["First one here.", "Second, that follows."],
        "<p>One &lt;b&gt; &#39;q&#39; &eacute; &amp;amp; two.</p><!-- <p>no</p> -->": ["One <b> 'q' é &amp; two."],
        "<p>Broken</p><? no ?><p>here, it is.</p>": ["Broken", "here, it is."],
    }
    pages = [article.format(body) for body in cases]
    cut = "<article><h1>T</h1><p>First part, with enough words. And more.</p><p class='x"
    got = [r["text"].split("\n") for r in html_text.main_text(spark.createDataFrame([(i, "u", p) for i, p in enumerate([*pages, cut])], "page_id long, url string, html string")).orderBy("page_id").collect()]
    for text, want in zip(got, cases.values()):
        assert text == ["T", *want, "The end of it, and enough words to be sure."]
    assert got[-1] == ["T", "First part, with enough words. And more."]
    assert html_text.main_text(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


def test_html_against_a_plain_walk(spark):
    """Pages of other layouts than those learned from, against a walk over the tree that knows what to leave out."""
    from html.parser import HTMLParser

    class Walk(HTMLParser):
        def __init__(self):
            super().__init__()
            self.out, self.now, self.skip = [], "", 0

        def flush(self):
            if text := " ".join(self.now.split()):
                self.out.append(text)
            self.now = ""

        def handle_starttag(self, tag, attributes):
            if tag not in ("b", "a", "em"):
                self.flush()
            if self.skip or tag in ("nav", "header", "footer", "aside", "form", "script", "style", "title") or dict(attributes).get("data-out"):
                self.skip += 1

        def handle_endtag(self, tag):
            if tag not in ("b", "a", "em"):
                self.flush()
            self.skip -= bool(self.skip)

        def handle_data(self, data):
            if not self.skip:
                self.now += data

    draw = random.Random(21)
    say = lambda a, b: prose(draw, draw.randint(a, b), "lorem ipsum dolor sit amet sed quia non".split()).capitalize() + "."
    pages = []
    for i in range(60):
        junk = lambda name, tag="div": f'<{tag} class="{name}" data-out="1"><p>{say(2, 8)}</p></{tag}>'
        body = "".join(f"<p>{say(8, 40)} <em>{say(1, 3)}</em> {say(5, 20)}</p>" + (f"<h2>{say(2, 5)}</h2>" if draw.random() < 0.3 else "") for _ in range(draw.randint(3, 9)))
        main = draw.choice([f"<main><h1>{say(2, 6)}</h1>{body}</main>", f'<div id="main-content"><h1>{say(2, 6)}</h1>{body}</div>', f'<section class="post-body">{body}</section>'])
        side = draw.choice([f"<aside><p>{say(3, 9)}</p></aside>", junk("sidebar-widget"), ""])
        tail = draw.choice([junk("user-comments", "section"), "", f"<form><label>{say(1, 2)}</label></form>"])
        menu = "<nav>" + "".join(f"<a href='#'>{say(1, 2)}</a> " for _ in range(5)) + "</nav>"
        pages.append(f"<html><head><title>{say(1, 4)}</title></head><body>{junk('cookie-consent')}<header><p>{say(1, 4)}</p></header>{menu}{main}{side}{tail}{junk('advert')}<footer>{say(2, 6)}</footer></body></html>")
    right = 0
    for r in html_text.main_text(spark.createDataFrame([(i, "u", p) for i, p in enumerate(pages)], "page_id long, url string, html string")).collect():
        walk = Walk()
        walk.feed(pages[r["page_id"]])
        walk.flush()
        right += r["text"].split("\n") == walk.out
    assert right >= 54  # the trees have seen none of these layouts
    long = f"<html><body><article>{'<p>' + say(9, 9) + '</p>'}" + "<p>word after word, and so on.</p>" * 60_000 + "</article></body></html>"
    assert html_text.main_text(spark.createDataFrame([(1, "u", long)], "page_id long, url string, html string")).first()["text"].count("\n") == 60_000


def test_decoding_is_consistent():
    page = html_text.Page("<body><div><p>a</p><p>b</p></div><div>c</div></body>")
    draw = np.random.default_rng(0)
    for _ in range(50):
        kept = html_text.decode(page, draw.normal(size=len(page.tags)))
        assert all(kept[page.parent[i]] for i in range(1, len(kept)) if kept[i])


@pytest.mark.parametrize("operator", [exact_dedup.exact_groups, quality_rules.quality, mixing.mix, simhash_dedup.near_groups, substring_dedup.remove_repeats, pii.find, language_id.identify, lambda d: byte_bpe.encode(d, digests=True)])
def test_empty_table(spark, operator):
    assert operator(table(spark, [])).count() == 0

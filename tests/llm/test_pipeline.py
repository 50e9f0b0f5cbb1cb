"""The pipeline against its stages done by hand."""

from __future__ import annotations

import base64
import hashlib
import random
import re

import corpus_pipeline
from planar.llm import byte_bpe, exact_dedup, mixing, quality_rules, simhash_dedup
from tests.llm.test_operators import prose, table


def test_run(spark, tmp_path):
    draw = random.Random(12)
    rows = [(i, prose(draw, draw.randint(12, 60)), "en", f"s{i % 4}") for i in range(60)]
    rows += [(100 + i, rows[i][1], "en", "s1") for i in range(5)] + [(200 + i, rows[i][1].replace(" ", "  "), "en", "s2") for i in range(5, 8)] + [(300, "too short", "en", "s0"), (301, None, "en", "s0"), (302, "x " * 100, "en", "s3")]
    table(spark, rows).write.parquet(str(tmp_path / "documents.parquet"))
    got = [r.asDict() for r in corpus_pipeline.run(spark, str(tmp_path)).collect()]
    poor = {r["doc_id"] for r in quality_rules.quality(table(spark, rows)).where("not kept").collect()}
    assert poor >= {300, 301, 302}
    seen, exact = set(), []
    for i, t, *rest in sorted(r for r in rows if r[0] not in poor):
        if (key := re.sub(r"[\x20\x09-\x0D]+", " ", t)) not in seen:
            seen.add(key)
            exact.append((i, t, *rest))
    heads = {r["doc_id"]: r["component_id"] for r in simhash_dedup.near_groups(table(spark, exact)).collect()}
    left = [r for r in exact if heads[r[0]] == r[0]]
    copies = {r["doc_id"]: r["copies"] for r in mixing.mix(table(spark, left)).collect()}
    assert sorted(r["doc_id"] for r in got) == sorted(i for i, c in copies.items() for _ in range(c))
    ids = {r["doc_id"]: r["ids"] for r in byte_bpe.encode(table(spark, left)).collect()}
    assert all(r["ids"] == ids[r["doc_id"]] and r["token_count"] == len(r["ids"]) for r in got)
    assert len(corpus_pipeline.STAGES) == 5


def test_dedup_counts_rows(spark):
    draw = random.Random(8)
    a, b, c, d = (prose(draw, 40) for _ in range(4))
    rows = [(1, a), (1, a), (1, a.replace(" ", "  ")), (2, a), (2, b), (3, c), (4, c), (None, b), (None, d), (None, d), (5, None), (5, None)]
    want = [("1", a), ("2", b), ("3", c), ("5", None), ("None", d)]
    assert len({r["component_id"] for r in simhash_dedup.near_groups(table(spark, [(i, t) for i, t in enumerate((a, b, c, d, None))])).collect()}) == 5
    for drop in (exact_dedup.drop_copies, simhash_dedup.drop_near_copies):
        left = drop(table(spark, rows))
        assert left.columns == table(spark, rows).columns
        assert sorted((str(r["doc_id"]), r["text"] and " ".join(r["text"].split())) for r in left.collect()) == want


def test_empty_table(spark, tmp_path):
    table(spark, []).write.parquet(str(tmp_path / "documents.parquet"))
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0


# the stages in plain Python, from their definitions and without the operators


def _kept_by_rules(rows):
    """A document fails by few or repeated words; on a host whose shrunk failure rate is above one half, mild faults count too."""
    judged = []
    for row in rows:
        words, lines = (row[1] or "").split(), [x for x in (row[1] or "").split("\n") if x.strip()]
        windows = [tuple(words[i : i + 5]) for i in range(len(words) - 4)]
        covered = {j for i, w in enumerate(windows) if windows.count(w) > 1 for j in range(i, i + 5)}
        symbols = sum(c in "#*$%&|<>" for c in row[1] or "")
        judged.append((row, len(words) < 10 or 100 * len(covered) > 20 * len(words), symbols > len(words) or 2 * (len(lines) - len(set(lines))) > len(lines)))
    hosts: dict = {}
    for row, base, mild in judged:
        hosts.setdefault(row[3], []).append(base or mild)
    rates = [sum(h) / len(h) for h in hosts.values()]
    mean = sum(map(sum, hosts.values())) / sum(map(len, hosts.values()))
    spread = max(sum(r * r for r in rates) / len(rates) - (sum(rates) / len(rates)) ** 2, 1e-6)
    weight = max(1.0, min(1e4, mean * (1 - mean) / spread - 1))
    bad = {h for h, x in hosts.items() if (sum(x) + mean * weight) / (len(x) + weight) > 0.5}
    return [row for row, base, mild in judged if not base and not (mild and row[3] in bad)]


def _near_heads(rows):
    import xxhash

    prints = {}
    for row in rows:
        words = re.sub("[A-Z]", lambda m: m[0].lower(), row[1]).split()
        hashes = [xxhash.xxh64_intdigest(" ".join(words[i : i + 4]).encode(), 42) for i in range(max(1, len(words) - 3))]
        prints[row[0]] = sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))
    head = {i: i for i in prints}
    changed = True
    while changed:
        changed = False
        for a in prints:
            for b in prints:
                if (prints[a] ^ prints[b]).bit_count() <= 4 and head[a] != head[b]:
                    head[a] = head[b] = min(head[a], head[b])
                    changed = True
    return [row for row in rows if head[row[0]] == row[0]]


def _copies(rows):
    size = {r[0]: len(r[1].split()) for r in rows}
    sources = sorted({r[3] for r in rows})
    weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(sources)}
    words = {s: sum(size[r[0]] for r in rows if r[3] == s) for s in sources}
    target, capped = {}, {}
    while len(capped) < len(sources):
        left = sum(words.values()) - sum(capped.values())
        free = [s for s in sources if s not in capped]
        target = {s: left * weight[s] / sum(weight[x] for x in free) for s in free}
        over = {s: 3 * words[s] for s in free if target[s] > 3 * words[s]}
        if not over:
            break
        capped |= over
    target |= capped
    copies = {}
    for s in sources:
        own = [r[0] for r in rows if r[3] == s]
        whole = int(target[s] // words[s])
        missing = target[s] - whole * words[s]
        certain: set = set()
        while True:  # shares in proportion to size, those above one are certain
            rest = missing - sum(size[i] for i in certain)
            share = rest / max(1, sum(size[i] ** 2 for i in own if i not in certain))
            if not (more := {i for i in own if i not in certain and share * size[i] > 1}):
                break
            certain |= more
        ranked = []
        for i in own:
            copies[i] = whole + (i in certain)
            if missing > 0 and i not in certain:
                u = (int(hashlib.md5(f"7:{i}".encode()).hexdigest()[:13], 16) + 0.5) / 2**52
                chance = share * size[i]
                ranked.append((u / (1 - u) * (1 - chance) / chance, i))
        before = 0
        for _, i in sorted(ranked):
            if before + size[i] / 2 > rest:
                break
            copies[i] += 1
            before += size[i]
    return copies


def test_run_against_plain_python(spark, tmp_path):
    from planar import _tokenizer_assets
    import tiktoken

    draw = random.Random(31)
    rows = [(i, prose(draw, draw.randint(6, 90)), "en", f"s{i % 5}") for i in range(80)]
    rows += [(100 + i, rows[i][1], "en", "s0") for i in range(6)] + [(200 + i, rows[40 + i][1] + " na", "en", "s4") for i in range(6)]
    rows += [(300 + i, "* # " * 20 + prose(draw, 15), "en", "bad") for i in range(6)] + [(400, None, "en", "s1"), (401, "ab cd " * 30, "en", "s2"), (402, prose(draw, 30), "en", "bad")]
    table(spark, rows).write.parquet(str(tmp_path / "documents.parquet"))
    left, seen = [], set()
    for row in sorted(_kept_by_rules(rows)):
        if (key := re.sub(r"[\x20\x09-\x0D]+", " ", row[1])) not in seen:
            seen.add(key)
            left.append(row)
    left = _near_heads(left)
    copies, texts = _copies(left), {r[0]: r[1] for r in left}
    with open(_tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), "rb") as lines:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
    encoding = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    want = sorted((i, encoding.encode_ordinary(texts[i])) for i, n in copies.items() for _ in range(n))
    got = sorted((r["doc_id"], r["ids"]) for r in corpus_pipeline.run(spark, str(tmp_path)).collect())
    assert got == want and 0 < len(left) < len(rows) - 14

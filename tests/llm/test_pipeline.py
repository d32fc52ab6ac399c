"""The pipeline against a brute-force version, its stages one after the other, and odd tables."""

import hashlib
import math
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from test_operators import SCHEMA, UPPER, WORD, brute_components, make_rows

import corpus_pipeline
from sample_upkeep.llm import queries, robust_rules, tokenise

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def stages(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    out = [docs.cache()]
    for _, f in corpus_pipeline.STAGES:
        out.append(f(spark, out[-1], SF).cache())
    return out


@pytest.fixture(scope="module")
def result(spark):
    return sorted(map(tuple, corpus_pipeline.run(spark, SF).select("doc_id", "start", "n_tokens", "ids_crc32").collect()), key=lambda r: r[1])


def ids(df):
    return sorted(r.doc_id for r in df.select("doc_id").collect())


def test_stages(stages):
    docs, ruled, single, clean, mixed, tokens = stages
    for before, after in zip(stages[:3], stages[1:4], strict=True):
        assert after.columns == docs.columns and set(ids(after)) < set(ids(before)) and len(set(ids(after))) == len(ids(after))
    assert mixed.columns == docs.columns and set(ids(mixed)) <= set(ids(clean))
    assert ids(tokens) == ids(mixed)


def test_run_equals_stages(stages, result):
    rows = stages[-1].select("doc_id", "start", "n_tokens", "ids_crc32").collect()
    assert sorted(map(tuple, rows), key=lambda r: r[1]) == result
    assert corpus_pipeline.ORACLE_SQL is None and len(corpus_pipeline.STAGES) == 5


def leaked(text, windows):
    words = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (text or "").translate(UPPER))
    return any(tuple(words[i : i + n]) in found for n, found in windows.items() for i in range(len(words) - n + 1))


def mixed_copies(docs):
    """doc_id to copies: targets filled up step by step, then prefix sums of one order for each source."""
    sizes = {i: len(WORD.findall(t or "")) for i, t, _ in docs}
    total = defaultdict(int)
    for i, _, s in docs:
        total[s] += sizes[i]
    weight = {s: (3, 1, 2)[k % 3] for k, s in enumerate(sorted(total, key=lambda s: (s is None, s)))}
    target, left, free = {}, 1.5 * sum(total.values()), set(total)
    while free:
        share = {s: left * weight[s] / sum(weight[x] for x in free) for s in free}
        over = {s for s in free if share[s] > 2 * total[s]}
        if not over:
            target |= share
            break
        for s in over:
            target[s], left = 2.0 * total[s], left - 2.0 * total[s]
        free -= over
    out = {}
    for s in total:
        own = sorted((sizes[i], hashlib.md5(str(i).encode()).hexdigest(), i) for i, _, x in docs if x == s)
        rate = target[s] / total[s] if total[s] else 0.0
        shift = (int(hashlib.md5(f"7:mix:{'n' if s is None else 's' + s}".encode()).hexdigest()[:5], 16) + 0.5) / 1048576
        for k, (_, _, i) in enumerate(own, 1):
            out[i] = min(math.floor(rate * k + shift) - math.floor(rate * (k - 1) + shift), math.ceil(rate))
    return out


def test_brute_force(spark, result):
    """All but the verdicts of the rules, which are the operator's own, worked out in one process."""
    table = spark.read.parquet(f"{SF}/documents.parquet")
    kept = {r.doc_id for r in robust_rules.judge(table).where("kept").collect()}
    docs = [(r.doc_id, r.text, r.source) for r in table.collect() if r.doc_id in kept]
    groups = brute_components([(i, t) for i, t, _ in docs], 5, 80)
    docs = [d for d in docs if groups[d[0]][1] == d[0]]
    windows = defaultdict(set)
    for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect():
        words = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (r.text or "").translate(UPPER))
        n = min(10, len(words))
        windows[n] |= {tuple(words[i : i + n]) for i in range(len(words) - n + 1)} if n else set()
    docs = [d for d in docs if not leaked(d[1], windows)]
    copies = mixed_copies(docs)
    library, want, start = tokenise.Encoder(queries.tokenizer_path()).tokenizer, [], 0
    for i, text, _ in sorted(docs):
        found = np.array([*library.encode(text or "", add_special_tokens=False).ids, 0], "<u4")
        for _ in range(copies[i]):
            want.append((i, start, len(found), zlib.crc32(found.tobytes())))
            start += len(found)
    assert result == want and len(want) > 50


def test_odd_tables(spark):
    """Nulls, empty and very long texts, repeated ids and clashing columns pass through all stages."""
    docs = spark.createDataFrame(make_rows(), SCHEMA)
    for some in (docs.limit(0), docs):
        now = some
        for name, f in corpus_pipeline.STAGES:
            after = f(spark, now, SF)
            if name != "token_planes":
                assert after.columns == docs.columns, name
            now = after.cache()
        before = Counter(r.doc_id for r in some.collect())
        assert set(r.doc_id for r in now.collect()) <= set(before)

"""The pipeline's stages, each on its predecessor's rows, against plain versions of what they decide."""

import collections
import re

import pytest

pytest.importorskip("sigrules._tokenizer_assets")
import corpus_pipeline  # noqa: E402

from sigrules.llm import decontamination, line_dedup, quality_rules  # noqa: E402
from sigrules.plans.storage import materialize  # noqa: E402

WORD = re.compile(r"[^\x20\x09-\x0D]+")


@pytest.fixture(scope="module")
def stages(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    out = [docs]
    for name, stage in corpus_pipeline.STAGES:
        out.append(materialize(stage(spark, out[-1], sf), f"test-{name}"))
    return out


def texts(df):
    return {r.doc_id: r.text for r in df.select("doc_id", "text").collect()}


def test_names_and_columns(stages):
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality_rules", "line_dedup", "near_duplicates", "decontamination", "packing"]
    assert all(df.columns == stages[0].columns for df in stages[1:-1]) and corpus_pipeline.ORACLE_SQL is None


def test_quality(stages):
    before, after = texts(stages[0]), texts(stages[1])

    def base_failed(text):
        words = WORD.findall(text or "")
        seen = collections.Counter(zip(words, words[1:], words[2:], strict=False))
        twice = {k + j for k in range(len(words) - 2) if seen[tuple(words[k : k + 3])] > 1 for j in range(3)}
        return len(words) < 50 or 100 * len(twice) > 50 * len(words)

    verdict = {r.doc_id: (r.base_failed, len(r.broken)) for r in quality_rules.judge(stages[0]).select("doc_id", "base_failed", "broken").collect()}
    assert all(verdict[i][0] == base_failed(t) for i, t in before.items())
    assert after == {i: t for i, t in before.items() if verdict[i] == (False, 0)} and 0 < len(after) < len(before)


def test_lines(stages):
    before, after = texts(stages[1]), texts(stages[2])
    normal = lambda x: line_dedup._normal_lines(x, [0])[0]
    kinds = {}
    for i, text in sorted(before.items()):
        for k, line in enumerate(text.split("\n")):
            if normal(line):
                kinds.setdefault(normal(line), []).append((i, k))
    # components of all pairs at the similarity, by comparing every two
    names = sorted(kinds, key=len)
    parent = {x: x for x in names}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, x in enumerate(names):
        for y in names[a + 1 :]:
            if len(x) < 0.8 * len(y) - 1e-6:
                break
            if line_dedup.near(x, y, int(0.2 * len(y) + 1e-9)):
                parent[root(x)] = root(y)
    first = {}
    for x, places in kinds.items():
        first[root(x)] = min(first.get(root(x), places[0]), *places)
    want = {}
    for i, text in before.items():
        lines = [x for k, x in enumerate(text.split("\n")) if not normal(x) or first[root(normal(x))] == (i, k)]
        if any(normal(x) for x in lines) or len(lines) == len(text.split("\n")):
            want[i] = "\n".join(lines)
    gone = lambda kept: sum(len(t.split("\n")) for t in before.values()) - sum(len(t.split("\n")) for t in kept.values())
    assert set(want) <= set(after) and gone(after) >= 0.9 * gone(want)  # candidates are found with a recall below one
    assert sum(after[i] == t for i, t in want.items()) >= 0.95 * len(want)


def test_near_duplicates(stages):
    before, after = texts(stages[2]), texts(stages[3])
    sets = {}
    for i, t in before.items():
        w = WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), t))
        sets[i] = {tuple(w[k : k + 5]) for k in range(len(w) - 4)} or ({tuple(w)} if w else set())
    home = {i: i for i in sets}

    def root(i):
        while home[i] != i:
            i = home[i]
        return i

    ids = sorted(sets)
    for k, a in enumerate(ids):
        for b in ids[k + 1 :]:
            if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
                home[max(root(a), root(b))] = min(root(a), root(b))
    assert after == {i: before[i] for i in ids if root(i) == i}


def test_decontamination_and_packing(stages, spark, sf):
    before, after = texts(stages[3]), texts(stages[4])
    items = [decontamination.Pattern(decontamination.normal_words(r.text)[1]) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    held = set()
    for i, t in before.items():
        whole = b" ".join(decontamination.normal_words(t)[1]).decode()
        if any(p.best(whole) <= 0.2 * len(p.text) for p in items):
            held.add(i)
    lost = set(before) - set(after)
    assert lost <= held and len(lost) >= 0.95 * len(held) and all(after[i] == before[i] for i in after)
    packed = stages[5].collect()
    assert {r.doc_id for r in packed} == set(after)
    filled = collections.Counter()
    for r in packed:
        filled[r.sequence_id] += r.length
    assert max(filled.values()) <= 2048 and len(filled) <= 1.03 * sum(filled.values()) / 2048 + 1

"""The pipeline against the same steps in plain Python."""

import collections
import re

import corpus_pipeline
from tracemine.llm import packing, pii, quality_rules
from tracemine.llm.queries import surrogate_key, vocabulary

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def near_groups(texts, k=5, percent=80):
    sets = {}
    for i, t in texts.items():
        w = WORD.findall(t.lower() if t.isascii() else "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t))
        sets[i] = {tuple(w[j : j + k]) for j in range(len(w) - k + 1)} or ({tuple(w)} if w else set())
    parent = {i: i for i in texts}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    index = collections.defaultdict(list)
    for i, s in sets.items():
        for g in s:
            index[g].append(i)
    for x in {tuple(sorted((a, b))) for v in index.values() for n, a in enumerate(v) for b in v[n + 1 :]}:
        a, b = sets[x[0]], sets[x[1]]
        if 100 * len(a & b) >= percent * len(a | b):
            p, q = find(x[0]), find(x[1])
            parent[max(p, q)] = min(p, q)
    return {i: find(i) for i in texts}


def test_pipeline(spark):
    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    kept = {r["doc_id"]: r["text"] for r in quality_rules.apply_rules(docs, keep=("text",)).where("kept").collect()}
    group = near_groups(kept)
    kept = {i: t for i, t in kept.items() if group[i] == i}
    seen, stripped = set(), {}
    for i in sorted(kept):
        t = kept[i]
        spots = [(m.start(), m.end()) for m in WORD.finditer(t)]
        w = [t[a:b] for a, b in spots]
        gone = set()
        for k in range(len(w) - 19):
            g = tuple(w[k : k + 20])
            if g in seen:
                gone.update(range(k, k + 20))
            seen.add(g)
        out, at = [], 0
        for n, (a, _) in enumerate(spots):
            if n in gone:
                stop = spots[n + 1][0] if n + 1 < len(spots) else len(t)
                out.append(t[at:a])
                at = stop
        stripped[i] = "".join(out) + t[at:]
    final = {i: pii.replace_entities(t, surrogate_key(spark))[0] for i, t in stripped.items()}
    want = collections.Counter()
    for i, ids in zip(final, packing.encode_batch(vocabulary("word_bpe_49k.json"), list(final.values())), strict=True):
        want[i] = len(ids) // 4 + 1
    got = collections.Counter()
    for r in corpus_pipeline.run(spark, sf).collect():
        got[r["doc_id"]] += r["length"]
    assert got == want
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality_rules", "ngram_join", "substring_dedup", "pii", "best_fit_packing"]


def test_stages_keep_the_columns(spark, docs):
    for _, stage in corpus_pipeline.STAGES[:-1]:
        assert stage(spark, docs, "").columns == docs.columns

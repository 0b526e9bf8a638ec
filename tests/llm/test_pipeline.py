"""The pipeline on small tables: every stage keeps its contract, and the whole agrees with plain Python."""

import zlib

import pytest

corpus_pipeline = pytest.importorskip("corpus_pipeline")
from agglib.llm.common import materialise  # noqa: E402

SF = "/root/testdata/sf0.001"


def test_stages(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    columns, texts = docs.columns, {r.doc_id: r.text for r in docs.collect()}
    counts = []
    for name, stage in corpus_pipeline.STAGES:
        out = materialise(stage(spark, docs, SF), "test-stage")
        counts.append(out.count())
        if name != corpus_pipeline.STAGES[-1][0]:
            assert out.columns == columns
            assert all(texts[r.doc_id] == r.text for r in out.select("doc_id", "text").collect())
            docs = out
    assert counts[1] <= counts[0] and counts[2] <= counts[1] and counts[4] == counts[3]


def test_run_writes_every_taken_document(spark):
    import numpy as np
    from tokenizers import Tokenizer

    from agglib.llm.queries import tokenizer_path

    t = Tokenizer.from_file(tokenizer_path())
    texts = {r.doc_id: r.text for r in spark.read.parquet(f"{SF}/documents.parquet").collect()}
    at = 0
    for r in sorted(corpus_pipeline.run(spark, SF).collect(), key=lambda r: r.start):
        ids = np.array([*t.encode(texts[r.doc_id], add_special_tokens=False).ids, 0], "<u4")
        assert (r.start, r.n_tokens, r.ids_crc32) == (at, len(ids), zlib.crc32(ids.tobytes()))
        at += len(ids)


def test_stages_on_awkward_rows(spark):
    rows = [(None, None, None, None, None), (1, "", "en", None, 0), (2, None, "en", "a", None), (3, "x " * 4000, "en", "a", 1), (3, "x " * 4000, "en", "a", 1)]
    schema = "doc_id long, text string, lang string, source string, n_chars long"
    for some in (rows, []):
        docs = spark.createDataFrame(some, schema)
        for _, stage in corpus_pipeline.STAGES:
            stage(spark, docs, SF).collect()


def test_pipeline_equals_plain_python(spark):
    """Language, near copies, passages: the documents that reach the mix, by plain Python over the same texts."""
    import collections

    from agglib.llm import decontam, langid

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    rows = {r.doc_id: r.text for r in docs.collect()}
    stages = dict(corpus_pipeline.STAGES)
    known = {r.doc_id for r in stages["language ID"](spark, docs, SF).collect()}
    # Language: the share of a text's n-grams that a language's own sample holds, by sets instead of filters.
    model = langid.learn(docs.where(~langid.held_out(docs.doc_id)))
    assert known == {i for i, t in rows.items() if model.known([t], 0.4, 5.0)[0]}
    left = docs.where(docs.doc_id.isin(sorted(known)))

    def shingles(text):
        w = (text or "").encode().lower().split()
        return frozenset([tuple(w[i : i + 5]) for i in range(len(w) - 4)] if len(w) >= 5 else [tuple(w)] if w else [])

    sets, up = {i: shingles(rows[i]) for i in known}, {i: i for i in known}
    holders = collections.defaultdict(list)
    for i, s in sets.items():
        for x in s:
            holders[x].append(i)

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for i, s in sorted(sets.items()):
        shared = collections.Counter(j for x in s for j in holders[x] if j < i)
        for j, n in shared.items():
            if 100 * n >= 80 * (len(s) + len(sets[j]) - n) and find(i) != find(j):
                a, b = sorted((find(i), find(j)))
                up[b] = a
    single = {i for i in known if not sets[i] or find(i) == i}
    once = stages["MinHash near-dedup"](spark, left, SF)
    assert {r.doc_id for r in once.collect()} == single
    # Passages: every alignment of every item.
    items = [(r.text or "").lower().split() for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]

    def dirty(text):
        own = (text or "").lower().split()
        at = collections.defaultdict(list)
        for i, w in enumerate(own):
            at[w].append(i)
        for item in items:
            wide = min(13, len(item))
            if len(item) < decontam.MIN_ITEM:
                continue
            hits = collections.Counter(i - k for k, w in enumerate(item) for i in at.get(w, ()))
            for off, n in hits.items():
                if n >= 0.8 * wide:
                    same = [own[off + k] == w for k, w in enumerate(item) if 0 <= off + k < len(own)]
                    if any(sum(same[k : k + wide]) >= 0.8 * wide for k in range(len(same) - wide + 1)):
                        return True
        return False

    clean = stages["benchmark decontamination"](spark, once, SF)
    assert {r.doc_id for r in clean.collect()} == {i for i in single if not dirty(rows[i])}
    # The mix takes each source to its target, a document twice at most.
    weights, sizes = (3, 1, 2), collections.Counter()
    source = {r.doc_id: r.source for r in clean.collect()}
    for i, s in source.items():
        sizes[s] += len((rows[i] or "").split())
    order = sorted(s for s in sizes if s is not None) + [None] * (None in sizes)
    weight = {s: weights[k % 3] for k, s in enumerate(order)}
    target, open_, total = {}, set(order), 1.5 * sum(sizes.values())
    while open_:
        level = (total - sum(target.values())) / sum(weight[s] for s in open_)
        full = {s for s in open_ if level * weight[s] > 2 * sizes[s]}
        target |= {s: 2.0 * sizes[s] if full else level * weight[s] for s in full or open_}
        open_ -= full or open_
    mixed = stages["mixing sources to target weights"](spark, clean, SF)
    times, taken = collections.Counter(), collections.Counter()
    for r in mixed.select("doc_id", "source", "text").collect():
        times[r.doc_id] += 1
        taken[r.source] += len((r.text or "").split())
    assert max(times.values()) <= 2 and set(times) <= set(source)
    # Documents are taken whole: a source misses its target by its largest document at most.
    assert all(abs(taken[s] - target[s]) <= max(len((rows[i] or "").split()) for i in source if source[i] == s) for s in order)

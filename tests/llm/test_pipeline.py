"""The pipeline against its stages in plain Python."""

import corpus_pipeline
from compare import SMALL
from test_operators import components_brute, dedup_brute, words

from logshred.llm import lattice, pieces


def test_run_equals_brute_force(spark):
    import re

    docs = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{SMALL}/documents.parquet").collect()}
    kept = {i: t for i, t in docs.items() if t and any(c.isalpha() for c in t)}
    cut = dedup_brute(sorted(kept.items()), 50)
    kept = {i: cut[i] for i in kept if cut[i] == kept[i] or words(cut[i])}
    comp, sets = components_brute(list(kept.items()))
    kept = {i: t for i, t in kept.items() if comp[i] == i}
    low = str.maketrans({i: i + 32 for i in range(65, 91)})
    tokens = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (t or "").translate(low))
    grams = set()
    for r in spark.read.parquet(f"{SMALL}/benchmark.parquet").collect():
        w = tokens(r["text"])
        grams |= {tuple(w[i : i + 10]) for i in range(max(1, len(w) - 9))} if w else set()
    lens = {len(g) for g in grams}

    def hit(t):
        w = tokens(t)
        return any(tuple(w[i : i + m]) in grams for m in lens for i in range(len(w) - m + 1))

    kept = {i: t for i, t in kept.items() if not hit(t)}
    got = {r["doc_id"]: r for r in corpus_pipeline.run(spark, SMALL).collect()}
    assert {i: r["text"] for i, r in got.items()} == kept
    vocab = lattice.Vocabulary.load()
    assert all(r["decoded_ok"] and pieces.decode(r["piece_ids"], vocab) == r["text"] for r in got.values())


def test_stages_keep_columns(spark, odd, none):
    for docs in (odd.selectExpr("*", "1L as n_chars"), none.selectExpr("*", "0L as n_chars")):
        for _, stage in corpus_pipeline.STAGES[:-1]:
            docs = stage(spark, docs, SMALL)
            assert docs.columns == corpus_pipeline.COLUMNS
        assert corpus_pipeline.STAGES[-1][1](spark, docs, SMALL).count() == docs.count()

"""Each operator on odd rows and empty tables, and against a brute-force version."""

import hashlib
import math
import re
import zlib
from collections import Counter

import numpy as np
import pytest
from compare import MEDIUM, SMALL, assert_same, connection
from pyspark.sql import functions as F

from logshred.llm import decontaminate, graph, language, lattice, line_dedup, lm, ngram_join, pieces, pii, quality, queries, toxicity, urls

LOWER = str.maketrans({i: i + 32 for i in range(65, 91)})


def words(text):
    return re.findall(r"[^\x20\x09-\x0D]+", text or "")


def docs(spark):
    return spark.read.parquet(f"{SMALL}/documents.parquet")


def frame(spark, texts):
    return spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")


@pytest.mark.parametrize("name", sorted(queries.ORACLES))
def test_oracle(spark, name):
    assert_same(queries.QUERIES[name](spark, SMALL), connection(SMALL), queries.ORACLES[name])


# ---- language-model scores -------------------------------------------------------------------------------------------


def test_lm_base_scores(spark):
    rows = docs(spark).select("doc_id", "text").toPandas()
    got = lm.score_documents(docs(spark).select("doc_id", "text"), chunk_bytes=100_000).toPandas().set_index("doc_id")
    train = {i: zlib.crc32(str(i).encode()) % 5 != 1 for i in rows.doc_id}
    tokens = {i: [*words(t.translate(LOWER)), None] for i, t in zip(rows.doc_id, rows.text)}
    c = Counter(w for i, ts in tokens.items() if train[i] for w in ts)
    n, v = sum(c.values()), len(c)
    for i, ts in tokens.items():
        r = got.loc[i]
        assert (r.n_tokens, r.n_known, r.train_tokens, r.held_out) == (len(ts), sum(c[w] > 0 for w in ts), n, not train[i])
        assert math.isclose(r.base_score, sum(math.log10((c[w] + 0.5) / (n + 0.5 * (v + 1))) for w in ts), rel_tol=1e-9)
    held = got[got.held_out]
    assert held.score.sum() > held.base_score.sum()


def em_brute(bins, types, rounds=200):
    """Expectation-maximisation event by event: {bucket: weights of bigram, unigram, uniform}, with one event as prior."""
    out = {b: [0, 0.5, 0.5] if b == 0 else [1 / 3] * 3 for b in range(48)}
    for b in {k[0] for k in bins}:
        for _ in range(rounds):
            got = [(b > 0) / 3, 1 / 3, 1 / 3]
            for (at, f2, f1), n in bins.items():
                if at == b:
                    parts = [w * p for w, p in zip(out[b], (f2, f1, 1 / (types + 1)))]
                    got = [g + n * x / sum(parts) for g, x in zip(got, parts)]
            out[b] = [g / sum(got) for g in got]
    return out


def test_lm_model_by_hand(spark):
    texts = ["a b a b", "a b c", "b a", "c c c", "a b", "q a b"] * 3
    df = frame(spark, texts)
    got = lm.score_documents(df).toPandas().set_index("doc_id")
    train = [i for i in range(len(texts)) if zlib.crc32(str(i).encode()) % 5 != 1]
    seq = {i: [*texts[i].split(), "</s>"] for i in range(len(texts))}
    uni = Counter(w for i in train for w in seq[i])
    bi = Counter(p for i in train for p in zip(["</s>", *seq[i]], seq[i]))
    n, v = sum(uni.values()), len(uni)
    bins = Counter()
    for (a, b), k in bi.items():
        h = uni[a] - 1
        bins[h.bit_length(), (k - 1) / max(h, 1), (uni[b] - 1) / (n - 1)] += k
    weights = em_brute(bins, v)
    for i, ts in seq.items():
        total = 0.0
        for a, b in zip(["</s>", *ts], ts):
            lam = weights[uni[a].bit_length()]
            total += math.log10(lam[0] * bi[a, b] / max(uni[a], 1) + lam[1] * uni[b] / n + lam[2] / (v + 1))
        assert math.isclose(got.loc[i].score, total, rel_tol=1e-6)


def test_lm_scores_outlive_other_splits(spark):
    """Chunks are numbered once: what is left to run does not mind how the input would be split by then."""
    df = spark.read.parquet(f"{SMALL}/documents.parquet").select("doc_id", "text")
    want = {r["doc_id"]: r["score"] for r in lm.score_documents(df, chunk_bytes=50_000).collect()}
    scored = lm.score_documents(df, chunk_bytes=50_000)
    keys = ("spark.sql.files.maxPartitionBytes", "spark.sql.files.openCostInBytes")
    held = {k: spark.conf.get(k) for k in keys}
    try:
        for k in keys:
            spark.conf.set(k, "20000")
        got = {r["doc_id"]: r["score"] for r in scored.collect()}
    finally:
        for k, v in held.items():
            spark.conf.set(k, v)
    assert got.keys() == want.keys() and all(math.isclose(got[i], want[i], rel_tol=1e-9) for i in want)


def test_lm_weights_from_all_chunks(spark):
    texts = [f"a b{i % 3} a b c{i % 7}" if i % 2 else f"c{i % 5} c{i % 7} a q{i}" for i in range(300)]
    want = {r["doc_id"]: r["score"] for r in lm.score_documents(frame(spark, texts).coalesce(1)).collect()}
    got = {r["doc_id"]: r["score"] for r in lm.score_documents(frame(spark, texts).repartition(60), chunk_bytes=1).collect()}
    assert got.keys() == want.keys() and all(math.isclose(got[i], want[i], rel_tol=1e-9) for i in want)


def test_lm_odd_rows(odd, none):
    rows = lm.score_documents(odd).collect()
    assert len(rows) == odd.count() and all(r["score"] <= 0 and r["n_tokens"] >= 1 for r in rows)
    assert [r["n_tokens"] for r in rows if r["doc_id"] in (2, 3, 4)] == [1, 1, 1]
    assert [r["held_out"] for r in rows if r["doc_id"] is None] == [False]
    assert lm.score_documents(none).count() == 0


def test_pack_round_trip():
    arrays = [np.array([1, 2**63, 5], np.uint64), np.zeros(0, np.uint64), np.arange(1000, dtype=np.uint64)]
    assert all((a == b).all() for a, b in zip(arrays, lm.unpack(lm.pack(*arrays))))


# ---- personal data ---------------------------------------------------------------------------------------------------

BASE = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+",
    "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
    "card": r"[0-9]([\x20-]?[0-9])+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}


def luhn(d):
    doubled = [int(c) if i % 2 == 0 else int(c) * 2 - 9 * (int(c) > 4) for i, c in enumerate(reversed(d))]
    return sum(doubled) % 10 == 0


def base_spans(text):
    out = []
    for order, (kind, pattern) in enumerate(BASE.items()):
        for m in re.finditer(pattern, text or ""):
            d = re.sub("[^0-9]", "", m.group())
            bad = (kind == "ip" and any(int(x) > 255 for x in m.group().split("."))) or (kind == "card" and not (12 <= len(d) <= 19 and luhn(d))) or (kind == "phone" and not 9 <= len(d) <= 15)
            out += [] if bad else [(m.start(), order, kind, m.end())]
    return ",".join(f"{k}:{a}:{b}" for a, _, k, b in sorted(out))


TRICKY = [
    "a@b.c.@d.e x@y.z..w@v.u 1.2.3.4.5.6.7.8 256.1.1.1 1.1.1.999 é 10.0.0.1",
    "4111 1111 1111 1111 and 4111-1111-1111-1112 +1 (555) 123-4567 +1-2 ++12345678901 +12 34 5",
    "日本 me@site.co 𝒳 5500005555555559, mail:+49 (30) 1234-567.",
    "1" * 5000 + " " + "1 " * 3000,
    "a." * 3000 + "@x.y",
    "user@host user@host.tld-",
]


def test_pii_base(spark, odd):
    rows = [(i, t) for i, t in enumerate(TRICKY)] + [(r["doc_id"], r["text"]) for r in docs(spark).select("doc_id", "text").collect()]
    df = spark.createDataFrame([(i, t) for i, (_, t) in enumerate(rows)], "doc_id long, text string")
    for r in pii.find(df).select("doc_id", pii.joined(F.col("base")).alias("b")).collect():
        assert r["b"] == base_spans(rows[r["doc_id"]][1])


def test_pii_contexts_find_unseen_identifiers(spark):
    seen = [f"text {i} please contact email: user{i}@site{i}.example.com thanks" for i in range(6)]
    df = frame(spark, [*seen, "now contact email: bob[at]hidden.example today", "chapter 12 of 40 is here", "the year 1999 was long"])
    got = {r["doc_id"]: r["s"] for r in pii.find(df).select("doc_id", pii.joined(F.col("spans")).alias("s")).collect()}
    assert "id:19:40" in got[6] and got[7] == "" and got[8] == ""


def test_pii_contexts_of_several_forms(spark):
    names = ["Anna", "Paul", "Zoe", "Max", "Ida", "Tom"]
    seen = [f"{n} phone: +49 30 12345{i}7 and more words" for i, n in enumerate(names)] + [f"{n.lower()}@site{i}.example.com wrote this" for i, n in enumerate(names)]
    texts = ["Kim phone: 555 123 4567 today", "phone: x99-abc", "y" * 80 + " phone: k77", "bob [at] host [dot] com wrote this", "page 12 of 40"]
    got = {r["doc_id"]: r["s"] for r in pii.find(frame(spark, [*seen, *texts])).select("doc_id", pii.joined(F.col("spans")).alias("s")).collect()}
    assert [got[len(seen) + i] for i in range(len(texts))] == ["id:11:23", "id:7:14", "id:88:91", "id:0:23", ""]


def test_pii_scores_brute_force(spark):
    import random

    rng = random.Random(2)
    edges = {}
    for _ in range(60):
        n = rng.randint(1, 9)
        edges[f"p{rng.randrange(9)}", rng.randrange(7)] = (n, rng.choice([0, 0, n, rng.randint(0, n)]))
    own = {s: sum(e for (_, t), (_, e) in edges.items() if t == s) / sum(n for (_, t), (n, _) in edges.items() if t == s) for _, s in edges}
    conf, score = dict(own), {}
    for _ in range(3):
        for p in {p for p, _ in edges}:
            mine = [(s, n, e) for (q, s), (n, e) in edges.items() if q == p]
            seeds = sum(e for _, _, e in mine)
            score[p] = sum(e + (n - e) * conf[s] for s, n, e in mine) / sum(n for _, n, _ in mine) * (1 - 0.5**seeds)
        for s in own:
            around = [(n, score[p]) for (p, t), (n, _) in edges.items() if t == s]
            conf[s] = max(own[s], sum(n * x for n, x in around) / sum(n for n, _ in around))
    df = spark.createDataFrame([(p, s, n, e) for (p, s), (n, e) in edges.items()], "pattern string, shape long, n long, seeds long")
    got = {r["pattern"]: r["score"] for r in pii.pattern_scores(df).collect()}
    assert got.keys() == score.keys() and all(math.isclose(got[p], score[p], rel_tol=1e-9) for p in got)


def test_pii_contexts_on_documents(spark):
    """Contexts add spans to the given documents, and find base spans again whose rows taught nothing."""
    df = spark.read.parquet(f"{MEDIUM}/documents.parquet").select("doc_id", "text")
    spans = lambda d: d.select("doc_id", F.explode("spans").alias("s")).select("doc_id", "s.kind", "s.start", "s.end")
    found = pii.find(df)
    assert spans(found).where("kind = 'id'").count() > 0
    held = spans(pii.find(df, unseeded_fold=0)).where(F.crc32(F.col("doc_id").cast("string")) % 5 == 0)
    base = held.where("kind <> 'id'").alias("b")
    added = held.where("kind = 'id'").alias("a")
    hit = added.join(base, (F.col("a.doc_id") == F.col("b.doc_id")) & (F.col("a.start") <= F.col("b.start")) & (F.col("b.end") <= F.col("a.end")))
    assert hit.select("b.doc_id", "b.start").distinct().count() >= 0.3 * base.count() > 0


def test_pii_long_texts_take_linear_time(spark):
    """Many candidates in one text, ties in all scores, a clash of column names."""
    text = "id 12345 x " * 40_000
    df = spark.createDataFrame([(1, text, 0), (2, "id 12345 x", 0)], "doc_id long, text string, base int")
    rows = pii.find(df).collect()
    assert len(rows) == 2 and all(r["spans"] == [] for r in rows)
    many = spark.createDataFrame([("777 " * 50_000,)], "value string").select(pii.spans(F.col("value"), "[0-9]+").alias("s"))
    assert many.select(F.size("s"), F.element_at("s", -1)["at"]).first()[:] == (50_000, 4 * 49_999)


def test_pii_odd_rows(odd, none):
    rows = pii.find(odd).collect()
    assert len(rows) == odd.count() and all(r["base"] == [] for r in rows if r["doc_id"] in (2, 3, 4))
    assert pii.find(none).count() == 0


# ---- pieces ----------------------------------------------------------------------------------------------------------


def all_segmentations(unit, vocab):
    buf = np.frombuffer(unit, np.uint8)
    arcs = {}
    for b, e, _, s in zip(*(x.tolist() for x in pieces.unit_arcs(buf, np.array([0, len(buf)]), vocab, pieces.Hasher()))):
        arcs.setdefault(b, []).append((e, s))

    def go(i):
        if i == len(buf):
            yield 0.0
        for e, s in arcs.get(i, []):
            for r in go(e):
                yield s + r

    return sorted(go(0), reverse=True)


def test_nbest_is_exact():
    vocab = lattice.Vocabulary.load()
    for unit in (b" hello", b" stand", " é日x".encode(), b"a", b"\n"):
        want = all_segmentations(unit, vocab)
        got = [s for s, _ in pieces.nbest_unit(unit, 8, vocab)]
        assert np.allclose(got, want[:8]) and len(got) == min(8, len(want))
        best, second, ids, _ = pieces.viterbi_units(np.frombuffer(unit, np.uint8), np.array([0, len(unit)]), vocab, pieces.Hasher())
        assert np.isclose(best[0], want[0]) and (len(want) == 1 or np.isclose(second[0], want[1]))
    text = " to be"
    want = sorted((a + b for a in all_segmentations(b"  to", vocab) for b in all_segmentations(b" be", vocab)), reverse=True)[:6]
    assert np.allclose([s for s, _ in pieces.nbest_text(text, 6, vocab)], want)


def test_pieces_round_trip(spark, odd, none):
    vocab = lattice.Vocabulary.load()
    rows = pieces.encode_documents(odd).collect()
    assert len(rows) == odd.count() and all(r["decoded_ok"] for r in rows)
    texts = Counter((r["doc_id"], r["text"]) for r in odd.collect())
    ids = {r["ids_sha256"] for r in rows}
    for (_, t), _n in texts.items():
        mine = [r for r in rows if pieces.decode(r["piece_ids"], vocab) == (t or "")]
        assert mine
        if t and len(t) < 1000:
            best = pieces.nbest_text(t, 4, vocab)
            assert np.allclose(mine[0]["scores"], [s for s, _ in best]) and hashlib.sha256(np.array(best[0][1], "<i4").tobytes()).hexdigest() in ids
    assert pieces.encode_documents(none).count() == 0


def test_nbest_ids_and_decoding(spark, odd):
    import sentencepiece

    vocab, sp = lattice.Vocabulary.load(), sentencepiece.SentencePieceProcessor(model_file=lattice.DEFAULT_MODEL)
    df = odd.withColumn("scores", F.lit("x"))
    rows = pieces.encode_documents(df, with_nbest=True)
    for r in rows.collect():
        assert len(r["scores"]) == len(r["nbest_ids"]) == len(r["nbest_sha256"]) and r["nbest_ids"][0] == r["piece_ids"]
        assert len(set(r["nbest_sha256"])) == len(r["nbest_sha256"]) and r["nbest_sha256"][0] == r["ids_sha256"]
        for ids, sha, s in zip(r["nbest_ids"], r["nbest_sha256"], r["scores"]):
            assert hashlib.sha256(np.array(ids, "<i4").tobytes()).hexdigest() == sha
            assert pieces.decode(ids, vocab) == (r["text"] or "")
            if r["text"] and r["text"].isascii() and r["text"].isprintable():
                assert math.isclose(sum(vocab.scores[i] for i in ids), s, rel_tol=1e-6) and sp.decode(ids).strip() == r["text"].strip()
    back = pieces.decode_documents(rows.withColumn("second", F.get("nbest_ids", F.lit(1))), "second", "again").select("text", "again", "second").collect()
    assert all(r["again"] == r["text"] if r["second"] is not None else r["again"] is None for r in back)
    assert [r["text"] for r in pieces.decode_documents(rows.drop("text")).collect()] == [r["text"] or "" for r in rows.select("text").collect()]


# ---- line runs -------------------------------------------------------------------------------------------------------


def dedup_brute(rows, min_words):
    """All runs of all lengths, compared as they are."""
    lines = {i: t.split("\n") for i, t in rows}
    first, gone = {}, {i: set() for i in lines}
    runs = []
    for i in sorted(lines):
        for a in range(len(lines[i])):
            for b in range(a + 1, len(lines[i]) + 1):
                run = tuple(lines[i][a:b])
                if sum(len(words(x)) for x in run) >= min_words:
                    first.setdefault(run, (i, a))
                    first[run] = min(first[run], (i, a))
                    runs.append((run, i, a, b))
    for run, i, a, b in runs:
        if (i, a) > first[run]:
            gone[i] |= set(range(a, b))
    return {i: "\n".join(x for k, x in enumerate(lines[i]) if k not in gone[i]) for i in lines}


def test_line_dedup_brute_force(spark):
    import random

    rng = random.Random(4)
    for size in (3, 7, 12):
        pool = [" ".join(["w"] * rng.randint(0, 4)) + f" {k}" * (k % 3 > 0) for k in range(5)] + [""]
        rows = [(i, "\n".join(rng.choice(pool) for _ in range(rng.randint(1, 9)))) for i in range(14)]
        df = spark.createDataFrame(rows, "doc_id long, text string")
        got = {r["doc_id"]: r["text"] for r in line_dedup.dedup_lines(df, size).collect()}
        assert got == dedup_brute(rows, size)


def test_line_dedup_long_documents(spark):
    """Time in proportion to the lines, also where a document is one repeated run, or one line over and over."""
    run = "\n".join(f"line {i} with some words" for i in range(12_000))
    rows = [(1, run + "\nfirst"), (2, run + "\nsecond"), (3, "same few words\n" * 6_000)]
    got = {r["doc_id"]: r for r in line_dedup.dedup_lines(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got[1]["text"] == rows[0][1] and got[2]["text"] == "second" and got[2]["n_removed"] == 12_000
    assert got[3]["text"] == "same few words\n" and got[3]["n_removed"] == 5_999


def test_line_dedup_copies_and_maximal_runs(spark):
    long, short = "\n".join(f"l{i} a b c" for i in range(20)), "two words\nor four"
    rows = [(5, long), (3, long), (3, long), (None, "x"), (7, short), (8, short), (9, None), (6, "new line here\n" + "\n".join(f"l{i} a b c" for i in range(3, 19)) + "\nend")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = [(r["doc_id"], r["text"], r["n_removed"]) for r in line_dedup.dedup_lines(df).collect()]
    assert Counter(got) == Counter([(5, "", 20), (3, long, 0), (3, long, 0), (None, "x", 0), (7, short, 0), (8, short, 0), (9, None, 0), (6, "new line here\nend", 16)])
    runs = [tuple(r) for r in line_dedup.repeated_line_runs(df).collect()]
    assert runs == [(6, 1, 16, 3, 3)]
    assert line_dedup.repeated_line_runs(df.where("false")).count() == 0


def test_line_dedup_odd_rows(spark, odd, none):
    clash = odd.withColumn("n_lines", F.lit("x"))
    rows = line_dedup.dedup_lines(clash, 5).collect()
    assert len(rows) == odd.count()
    assert sorted(str(r["text"]) for r in rows if r["doc_id"] == 1) == ["a b c d e f g"] * 2 + ["same id other text"]
    assert all(r["n_lines"] == 0 and r["text"] is None for r in rows if r["doc_id"] == 2)
    assert line_dedup.dedup_lines(none).count() == 0


# ---- toxicity --------------------------------------------------------------------------------------------------------


def test_decoder_restores_words(spark):
    text = " ".join(["stupid idiot hello less letter moron the fool class"] * 30)
    counts = next(toxicity.character_counts.__wrapped__(iter([frame(spark, [text]).select("text").toArrow().to_batches()[0]]))).to_pydict()
    c = np.zeros(27**3)
    c[counts["gram"]] = counts["n"]
    cost = toxicity.character_costs(c)
    assert np.allclose(np.exp(-cost).sum(axis=-1), 1)
    for token, word in (("1d10t", "idiot"), ("i.d.i.o.t", "idiot"), ("idiooot", "idiot"), ("m0r0n", "moron"), ("$tup1d", "stupid"), ("hello", "hello"), ("l3tter", "letter"), ("日本", "日本")):
        assert toxicity.decode(token, cost) == word


def viterbi_brute(token, cost):
    """The cheapest of all paths: (cost, word)."""
    paths = [(0.0, "")]
    code = lambda out, k: ord(out[-k]) - 96 if len(out) >= k else 0
    for ch in token:
        letters = [(ch, 0.0)] if "a" <= ch <= "z" else [(toxicity.PLAIN[ch], 0.5)] if ch in toxicity.PLAIN else [(x, 1.5) for x in toxicity.LEET.get(ch, "")]
        new = []
        for c, out in paths:
            for x, extra in letters:
                new.append((c + extra + cost[code(out, 2), code(out, 1), ord(x) - 96] + 12.0 * (out[-2:] == 2 * x), out + x))
            if out and any(x == out[-1] for x, _ in letters):
                new.append((c + 1.5, out))
            if ch in toxicity.NOISE or (ch in "!|+($" and out):
                new.append((c + 1.0, out))
        paths = new
    return min((c + cost[code(out, 2), code(out, 1), 0], out) for c, out in paths)


def test_decoder_is_exact():
    import random

    rng = random.Random(8)
    cost = -np.log(np.random.default_rng(8).dirichlet(np.full(27, 0.3), size=(27, 27)) + 1e-6)
    for _ in range(300):
        token = "".join(rng.choice("abbeelosé015@$!-.|") for _ in range(rng.randint(1, 7)))
        c, word = viterbi_brute(token, cost)
        assert toxicity.decode(token, cost) == (word or token), token
    tokens = ["".join(ch * rng.choice((1, 1, 2)) for ch in rng.sample("abelost", rng.randint(1, 6))) for _ in range(300)]
    ends = np.cumsum([len(t) for t in tokens])
    flat, at = toxicity.decode_doubled(np.frombuffer("".join(tokens).encode(), np.uint8), ends - [len(t) for t in tokens], ends, cost)
    assert [flat[a:b].tobytes().decode() for a, b in zip(at[:-1], at[1:])] == [viterbi_brute(t, cost)[1] for t in tokens]


def test_restored_words_are_features():
    """All of these hide the same word from a reader of bytes; a spelled-out one counts as one word."""
    cost = np.full((27, 27, 27), 9.0)
    for word in ("idiot", "moron"):
        a, b = 0, 0
        for ch in [*word, None]:
            c = ord(ch) - 96 if ch else 0
            cost[a, b, c] = 0.1
            a, b = b, c
    restorer = toxicity.Restorer(cost)

    def features(text):
        buf = np.frombuffer(text.lower().translate(LOWER).encode(), np.uint8)
        return set(restorer.features(buf, np.array([0, len(buf)]))[0].tolist())

    want = features("idiot")
    for text in ("i-diot", "id.iot", "iddiot", "1 d 1 0 t", "i d i o t", "idiooot", "1d10t", "!diot", "ídi0t!!", "i_d_i_o_t"):
        assert features(text) == want, text
    assert features("m 0 r 0 n") == features("moron") and len(features("1 2 3")) == 6 and len(features("a b")) == 4
    assert features("") == set() and features(" \n ") == set()


def test_toxicity_learns_obfuscated_words(spark):
    rng = np.random.default_rng(3)
    plain = "the of and river house green stone walks under light with many small birds".split()
    bad = ["moron", "idiot", "m0r0n", "i d i o t", "idiooot", "1d1ot"]
    rows, labels = [], []
    for i in range(400):
        w, toxic = list(rng.choice(plain, 20)), i % 3 == 0
        if toxic:
            w.insert(5, bad[i % 2] if zlib.crc32(str(i).encode()) % 5 else bad[i % len(bad)])
        rows.append((i, " ".join(w)))
        labels.append((i, int(toxic)))
    d, y = spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, toxic int")
    got = toxicity.learn_and_score(d, y).toPandas().set_index("doc_id")
    held = got[got.held_out]
    assert (held.predicted == [int(i % 3 == 0) for i in held.index]).mean() > 0.95


def test_toxicity_odd_rows(spark, odd, none):
    labels = spark.createDataFrame([(1, 1), (1, 0), (3, 0), (None, 1), (6, None), (7, 0)], "doc_id long, toxic int")
    rows = toxicity.learn_and_score(odd, labels).collect()
    assert len(rows) == odd.count() and all(0 <= r["score"] <= 1 for r in rows)
    assert toxicity.learn_and_score(none, labels).count() == 0
    assert toxicity.learn_and_score(odd, labels.where("false")).where("predicted = 0").count() == odd.count()


# ---- shingles --------------------------------------------------------------------------------------------------------


def shingles(text, k=5):
    w = words((text or "").translate(LOWER))
    return {tuple(w[i : i + k]) for i in range(max(1, len(w) - k + 1))} if w else set()


def components_brute(rows):
    sets = {i: shingles(t) for i, t in rows}
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    ids = sorted(sets)
    for a in ids:
        for b in ids:
            if a < b and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
                ra, rb = find(a), find(b)
                root[max(ra, rb)] = min(ra, rb)
    return {i: find(i) for i in ids}, sets


def test_join_brute_force(spark):
    import random

    rng = random.Random(9)
    vocab = [f"w{i}" for i in range(60)]
    rows = []
    for g in range(12):
        base = [rng.choice(vocab) for _ in range(rng.randint(6, 90))]
        for _ in range(rng.randint(1, 9)):
            w = list(base)
            for _ in range(rng.randint(0, 3)):
                w[rng.randrange(len(w))] = rng.choice(vocab)
            rows.append((len(rows) * 7 % 1009, " ".join(w)))
    rows += [(5001, "One two"), (5002, "one TWO"), (5003, ""), (5004, None), (5005, "a b c d e"), (5006, "a b c d e")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    want, sets = components_brute(rows)
    for block, hot in ((512, 10_000), (3, 5)):
        signed, links = ngram_join.similarity_links(df, block_rows=block, hot_sets=hot)
        comp = {r["node"]: r["component"] for r in graph.components(links).collect()}
        got = {r["doc_id"]: (comp.get(r["rep"], r["rep"]) if r["n"] else r["doc_id"], r["n"]) for r in signed.collect()}
        assert got == {i: (want[i], len(sets[i])) for i in want}


def test_join_counts_all_links(spark):
    import random

    rng = random.Random(5)
    rows = [(900, "one two"), (901, "ONE two"), (902, ""), (903, None)]
    for g in range(6):
        base = [f"g{g}w{i}" for i in range(100)]
        for i in range(2 + 3 * g):
            w = list(base)
            for _ in range(rng.randint(0, 2)):
                w[rng.randrange(100)] = f"x{rng.randrange(3)}"
            rows.append((100 * g + i, " ".join(w)))
    _, sets = components_brute(rows)
    classes = {}
    for i in sorted(sets):
        if sets[i]:
            classes.setdefault(frozenset(sets[i]), i)
    want = {(a, b) for x, a in classes.items() for y, b in classes.items() if a > b and 100 * len(x & y) >= 80 * len(x | y)}
    degree = Counter(i for pair in want for i in pair)
    df = spark.createDataFrame(rows, "doc_id long, text string")
    for block in (512, 3):
        links = [(r["u"], r["v"]) for r in ngram_join.similarity_links(df, block_rows=block)[1].collect()]
        assert len(links) == len(want) and set(links) == want
        got = {r["doc_id"]: r["n_links"] for r in ngram_join.near_duplicate_components(df, block_rows=block).collect()}
        assert got == {i: degree[classes[frozenset(x)]] if x else 0 for i, x in sets.items()}


def test_hot_shingles_go_around_the_fragments(spark):
    """A passage that most sets have is hot; with it and without, links are those of brute force."""
    import random

    rng = random.Random(6)
    passage = " ".join(f"p{i}" for i in range(30))
    rows = []
    for g in range(40):
        own = [f"g{g}w{i}" for i in range(rng.choice((4, 60, 140)))]
        for _ in range(rng.randint(1, 4)):
            w = list(own)
            w[rng.randrange(len(w))] = f"x{rng.randrange(4)}"
            rows.append((len(rows), passage + " " + " ".join(w)))
    df = spark.createDataFrame(rows, "doc_id long, text string").coalesce(1)
    told = ngram_join._signed(df.selectExpr("doc_id", "text", "0L as version"), 5, 2000)
    assert 26 <= len(ngram_join.hot_shingles(told, 30)) <= 40 and len(ngram_join.hot_shingles(told, 10**6)) == 0
    want, _ = components_brute(rows)
    for hot in (30, 10**6):
        got = {r["doc_id"]: r["component_id"] for r in ngram_join.near_duplicate_components(df, hot_sets=hot, chunk_bytes=2000).collect()}
        assert got == want


def test_join_odd_rows(odd, none):
    rows = ngram_join.near_duplicate_components(odd).collect()
    assert len(rows) == odd.count()
    assert all(r["component_id"] == r["doc_id"] and r["n_shingles"] == 0 for r in rows if r["doc_id"] in (2, 3, 4))
    assert [r["component_id"] for r in rows if r["doc_id"] is None] == [None]
    assert ngram_join.near_duplicate_components(none).count() == 0


def test_components(spark):
    edges = [(i, i + 1) for i in range(40)] + [(100, i) for i in range(101, 160)] + [(7, 7), (200, 201), (201, 200)]
    got = {r["node"]: r["component"] for r in graph.components(spark.createDataFrame(edges, "u long, v long")).collect()}
    assert all(got[i] == 0 for i in range(41)) and all(got[i] == 100 for i in range(100, 160)) and got[201] == got[200] == 200


# ---- benchmark -------------------------------------------------------------------------------------------------------


def test_decontamination_blocks_and_short_items(spark):
    items = spark.createDataFrame([(1, "one two three"), (2, " ".join(f"k{i}" for i in range(14))), (3, ""), (4, None), (None, "zz yy"), (10, "One, TWO-three!")], "item_id long, text string")
    texts = ["x one two three y", " ".join(f"k{i}" for i in range(2, 13)), " ".join(f"k{i}" for i in range(9)), "two three one", None, "ONE two; three one two three"]
    df = frame(spark, texts)
    for size in (1 << 25, 200):
        got = {r["doc_id"]: (r["n_hit"], r["item_ids"]) for r in decontaminate.contamination(df, items, block_bytes=size).collect()}
        assert got == {0: (3, ["1", "10"]), 1: (11, ["2"]), 2: (0, []), 3: (0, []), 4: (0, []), 5: (6, ["1", "10"])}


def test_decontamination_odd_rows(spark, odd, none):
    items = spark.createDataFrame([(1, "same id other text")], "item_id long, text string")
    rows = decontaminate.contamination(odd.withColumn("n_hit", F.lit("x")), items).collect()
    assert len(rows) == odd.count() and sum(r["contaminated"] for r in rows) == 1
    assert decontaminate.contamination(none, items).count() == 0 and decontaminate.contamination(odd, items.where("false")).where("contaminated").count() == 0


# ---- URLs ------------------------------------------------------------------------------------------------------------


def test_url_rules_and_parts(spark):
    cases = [
        ("http://A.Example.ORG/es/1?x#y", "a.example.org", "/es/1", "example.org/es/"),
        ("https://example.org/en/12", "example.org", "/en/12", "example.org/en/1"),
        ("https://example.org/en/2", "example.org", "/en/2", "org/"),
        ("x://notexample.org/es/", "notexample.org", "/es/", "org/"),
        ("http://org/", "org", "/", "org/"),
        ("http://a.com/fr/b", "a.com", "/fr/b", "com/fr/"),
        ("http://a.com/de/", "a.com", "/de/", "com/de/"),
        ("http://a.com/it/", "a.com", "/it/", None),
        ("http://a.org", "a.org", "", None),
        ("http://a.org?q=/x", "a.org", "", None),
        ("no scheme /fr/", "", "", None),
        (None, "", "", None),
        ("a://b://c/d", "b:", "//c/d", None),
    ]
    df = spark.createDataFrame([(i, c[0]) for i, c in enumerate(cases)], "page_id long, url string").withColumn("verdict", F.lit(1))
    for r in urls.filter_urls(df).collect():
        assert (r["host"], r["path"], r["rule"]) == cases[r["page_id"]][1:] and r["verdict"] in ("allow", "block")
    assert urls.filter_urls(df.where("false")).count() == 0


def test_url_model_follows_training(spark):
    rows = [(i, f"http://s{i}.org/en/good-{i}") for i in range(60)] + [(100 + i, f"http://s{i}.com/de/casino-win-{i}") for i in range(60)] + [(500, "http://q.net/en/good-5"), (501, "http://q.net/de/casino-win-5")]
    got = {r["page_id"]: r["verdict"] for r in urls.filter_urls(spark.createDataFrame(rows, "page_id long, url string")).collect()}
    assert got[500] == "allow" and got[501] == "block" and got[0] == "allow" and got[100] == "block"


def url_brute(rows):
    """Scores and threshold by tables of all contexts of each order: {url: score}, threshold."""
    plain = lambda u: "\2" * 4 + "".join(c if ord(c) < 128 else "\1" for c in u.translate(LOWER)) + "\3"
    tables = {"allow": [Counter() for _ in range(5)], "block": [Counter() for _ in range(5)]}
    for u, ruled in rows:
        p = plain(u)
        for i in range(4, len(p)):
            for k in range(5):
                if ruled:
                    tables[ruled][k][p[i - k : i], p[i]] += 1

    def logp(t, p, i):
        out = 1 / 256
        for k in range(5):
            seen = [n for (h, _), n in t[k].items() if h == p[i - k : i]]
            if seen:
                out = (t[k][p[i - k : i], p[i]] + len(seen) * out) / (sum(seen) + len(seen))
        return math.log(out)

    score = {}
    for u in {u for u, _ in rows}:
        p = plain(u)
        score[u] = sum(logp(tables["allow"], p, i) - logp(tables["block"], p, i) for i in range(4, len(p))) / (len(p) - 4)
    stats = {}
    for c in tables:
        each = [score[u] for u, r in rows if r == c]
        stats[c] = (sum(each) / len(each), float(np.std([score[u] for u in {u for u, r in rows if r == c}], ddof=1)))
    (a, s), (b, t) = stats["allow"], stats["block"]
    return score, (a * t + b * s) / (s + t)


def test_url_model_brute_force(spark):
    pages = [(r["page_id"], r["url"]) for r in spark.read.parquet(f"{SMALL}/pages.parquet").select("page_id", "url").collect()]
    pages += [(9000, pages[0][1]), (9001, "http://é.net/日本"), (9002, ""), (9003, "x" * 3000)]
    df = spark.createDataFrame(pages, "page_id long, url string")
    judged = {r["page_id"]: r for r in urls.filter_urls(df).collect()}
    host = lambda u: urls.parse(F.col(u))
    ruled = {r["page_id"]: r["v"] for r in df.select("page_id", urls.matched_rule(*host("url"))["verdict"].alias("v")).collect()}
    score, limit = url_brute([(u, ruled[i]) for i, u in pages])
    again = {r["page_id"]: r["score"] for r in urls.filter_urls(df, broadcast_rows=10).collect()}
    for i, u in pages:
        if ruled[i]:
            assert judged[i]["verdict"] == ruled[i] and judged[i]["score"] is None
        else:
            want = score[u] if u else 0.0
            assert math.isclose(judged[i]["score"], want, rel_tol=1e-9, abs_tol=1e-12) and math.isclose(again[i], want, rel_tol=1e-9, abs_tol=1e-12)
            assert judged[i]["verdict"] == ("allow" if want >= limit else "block")


def test_url_odd_rows(spark):
    df = spark.createDataFrame([(1, None), (1, None), (2, ""), (3, "http://a.net/" + "y" * 50_000), (4, "http://a.net/"), (4, "http://a.net/")], "page_id long, url string")
    rows = urls.filter_urls(df.withColumns({"score": F.lit("x"), "_m": F.lit(1)})).collect()
    assert len(rows) == 6 and all(r["verdict"] == "allow" and r["score"] == 0 for r in rows)  # no training: ties at 0
    assert urls.filter_urls(spark.createDataFrame([(1, 5)], "page_id long, url int")).first()["host"] == ""
    assert urls.threshold((2.0, 0.0), (1.0, 0.0)) == 1.5 and urls.threshold((2.0, 1.0), (-1.0, 0.5)) == 0.0 and urls.threshold(None, (1.0, 1.0)) == 0.0


# ---- quality ---------------------------------------------------------------------------------------------------------


def test_repeated_windows(spark):
    texts = ["a b c d e f g h " * 3, "a b c d e f g", "a b c d e f g h", " ".join("abcdefgh") + " x " + " ".join("abcdefgh"), "q " * 40]
    got = {r["doc_id"]: r["n_repeat_words"] for r in quality.apply_rules(frame(spark, texts)).collect()}

    def brute(t):
        w, hit = t.split(), set()
        win = [tuple(w[i : i + 8]) for i in range(len(w) - 7)]
        for i, x in enumerate(win):
            if win.count(x) > 1:
                hit |= set(range(i, i + 8))
        return len(hit)

    assert got == {i: brute(t) for i, t in enumerate(texts)}


def test_quality_odd_rows(odd, none):
    rows = quality.apply_rules(odd.withColumn("kept", F.lit("x"))).collect()
    assert len(rows) == odd.count() and all(r["n_words"] == 0 and r["base_failed"] and r["kept"] is False for r in rows if r["doc_id"] in (2, 3, 4))
    assert quality.apply_rules(none).count() == 0


# ---- language --------------------------------------------------------------------------------------------------------


def test_forward_sums_all_segmentations():
    vocab = lattice.Vocabulary.load()
    p = np.full((len(vocab.pieces), 2), 1e-3)
    p[:, 1] = np.linspace(1e-4, 2e-3, len(p))
    for word in ("the", "é日", "banana"):
        raw = np.frombuffer(word.encode(), np.uint8)
        buf, offs = language.gather(raw, np.array([0]), np.array([len(raw)]))
        lat = language.Lattice(buf, offs, vocab, language.Hasher())
        got = lat.forward(p)[lat.last[0]]
        whole = b" " + word.encode()
        table = {vocab.pieces[i]: i for i in np.flatnonzero(vocab.usable)}

        def total(i, k):
            if i == len(whole):
                return 1.0
            s = p[vocab.byte_id[whole[i]], k] * total(i + 1, k)
            return s + sum(p[table[whole[i:j]], k] * total(j, k) for j in range(i + 1, len(whole) + 1) if whole[i:j] in table)

        assert np.allclose(got, [total(0, 0), total(0, 1)])
        counts = lat.expected(p[:, [0]], np.ones(1))
        assert math.isclose(sum(counts * vocab.lens), len(whole), rel_tol=1e-6)


def test_long_words_are_summed_whole():
    """A word of any length is one lattice: logarithms give what products give, and what a plain recursion gives."""
    vocab = lattice.Vocabulary.load()
    p = np.stack([np.full(len(vocab.pieces), 1e-7), np.linspace(1e-8, 1e-3, len(vocab.pieces))], axis=1)
    texts = ["banana", "x" * 33, "日本語の文章には空白がありません" * 40, "é"]
    raw = np.frombuffer("".join(texts).encode(), np.uint8)
    ends = np.cumsum([len(t.encode()) for t in texts])
    starts = ends - [len(t.encode()) for t in texts]
    got = language.log_sums(raw, starts, ends, vocab, p, language.Hasher())
    table = {vocab.pieces[i]: i for i in np.flatnonzero(vocab.usable)}
    for t, row in zip(texts, got):
        whole = b" " + t.encode()
        for k in range(2):
            alpha = [0.0] + [-math.inf] * len(whole)
            for j in range(1, len(whole) + 1):
                terms = [alpha[j - 1] + math.log(p[vocab.byte_id[whole[j - 1]], k])]
                terms += [alpha[i] + math.log(p[table[whole[i:j]], k]) for i in range(max(0, j - 64), j) if whole[i:j] in table]
                top = max(terms)
                alpha[j] = top + math.log(sum(math.exp(x - top) for x in terms))
            assert math.isclose(row[k], alpha[-1], rel_tol=1e-9)
    lat = language.Lattice(*language.gather(raw, starts[:2], ends[:2]), vocab, language.Hasher())
    assert np.allclose(lat.log_expected(np.log(p[:, [0]]), np.array([3.0, 1.0])), lat.expected(p[:, [0]], np.array([3.0, 1.0])))


def test_language_held_out_accuracy(spark):
    df = language.learn_and_identify(docs(spark)).select("lang", "lang_pred", "held_out").toPandas()
    held = df[df.held_out]
    assert (held.lang == held.lang_pred).mean() >= 0.97


def test_language_odd_rows(odd, none):
    rows = language.learn_and_identify(odd).collect()
    assert len(rows) == odd.count() and all(0 <= r["score"] <= 1 for r in rows)
    assert all(r["lang_pred"] == "und" for r in rows if r["doc_id"] in (2, 3, 4, 6)) and {r["lang_pred"] for r in rows} <= {"en", "fr", "und"}
    assert language.learn_and_identify(none).count() == 0
    assert language.identify(odd, language.train(none)).where("lang_pred <> 'und'").count() == 0


def test_packed_numbers_come_back():
    """Counts of segments and frequencies of shingles are sent as 32-bit planes, the greatest included."""
    rng = np.random.default_rng(5)
    x = np.concatenate([rng.integers(0, 300, 40), [0, 65_536, (1 << 24) + 1, ngram_join._HOT_DF]])
    assert ngram_join.from_planes(np.frombuffer(ngram_join.planes(x), np.uint8)).tolist() == x.tolist()
    g = np.sort(rng.integers(0, 1 << 62, len(x)).astype(np.uint64))
    mine, df = ngram_join._unpack([g[:9].tobytes() + ngram_join.planes(x[:9]), g[9:].tobytes() + ngram_join.planes(x[9:])])
    assert mine.tolist() == g.tolist() and df.tolist() == x.tolist()

"""Corpus operators against direct enumeration of what their methods define, and on awkward tables."""

import random
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from bisectorder.llm import binary, decontamination, jaccard, packing, pii, secrets, sharding, suffixes, tokens, toxicity


def triples(s):
    """Gap-weighted mass of every three-letter subsequence within SPAN + 1 places."""
    out = {}
    for i in range(len(s)):
        for j in range(i + 1, len(s)):
            for k in range(j + 1, min(len(s), i + toxicity.SPAN + 1)):
                u = s[i] + s[j] + s[k]
                out[u] = out.get(u, 0.0) + toxicity.DECAY ** (k - i + 1)
    return out


def norm(n):
    n = max(n, 4)
    return sum(toxicity.DECAY ** (2 * (k - i + 1)) for i in range(n) for j in range(i + 1, n) for k in range(j + 1, min(n, i + toxicity.SPAN + 1))) ** 0.5


def kernel(s, t):
    a, b = triples(s), triples(t)
    return sum(v * b[u] for u, v in a.items() if u in b) / (norm(len(s)) * norm(len(t)))


def test_features_give_the_subsequence_kernel():
    rng = random.Random(2)
    words = ["".join(rng.choice("abcd") for _ in range(rng.randint(3, 12))) for _ in range(25)]
    x = toxicity.features(words)
    want = np.array([[kernel(s, t) for t in words] for s in words])
    assert np.abs(x @ x.T - want).max() < 1e-4


def test_folded_weights_score_as_the_sum_of_kernels():
    rng = random.Random(5)
    land = ["".join(rng.choice("abcde") for _ in range(rng.randint(4, 9))) for _ in range(8)]
    alpha = np.array([rng.uniform(-1, 1) for _ in land], np.float32)
    weights = alpha @ toxicity.features(land)
    words = ["".join(rng.choice("abcde") for _ in range(rng.randint(3, 30))) for _ in range(60)]
    got = toxicity.string_scores(words, weights)
    for s, value in zip(words, got, strict=True):
        parts = [s[: toxicity.STRETCHES[-1]]]
        parts += [s[i : i + w] for w in toxicity.STRETCHES if len(s) > w for i in range(len(s) - w + 1)]
        assert abs(value - max(sum(a * kernel(p, t) for a, t in zip(alpha, land, strict=True)) for p in parts)) < 1e-4


def test_decoding_finds_the_best_of_all_segmentations():
    rng = random.Random(15)
    seen = 0
    for _ in range(300):
        text = "".join(rng.choice("0123456789123456789.- (") for _ in range(rng.randint(8, 22)))
        cuts, segs = pii.segments(text, 0, len(text))
        if not segs or len(cuts) > 14:
            continue
        seen += 1
        names = {k for s in segs for k, _ in pii.span_features(text, cuts[s[0]], cuts[s[1]], s[2])}
        weights = {k: rng.uniform(-2, 2) for k in sorted(names)}
        score = {s: sum(weights[k] * v for k, v in pii.span_features(text, cuts[s[0]], cuts[s[1]], s[2])) for s in segs}

        def best(at, segs=segs, score=score, n=len(cuts)):
            if at >= n:
                return 0.0
            return max([best(at + 1), *(score[s] + best(s[1]) for s in segs if s[0] == at)])

        got = pii.decode(weights, text, 0, len(text))
        chosen = [s for s in segs if (s[2], cuts[s[0]], cuts[s[1]]) in got]
        assert len(chosen) == len(got) and all(a[2] <= b[1] for a, b in zip(got, got[1:], strict=False))
        assert abs(sum(score[s] for s in chosen) - best(0)) < 1e-9
    assert seen > 40


def test_held_out_sentences_with_personal_data():
    """Sentences drawn with another seed than the training sentences."""
    rng = random.Random(pii.SEED + 1)
    weights = pii.trained_weights()
    gold = found = right = 0
    for _ in range(1500):
        text, want = pii.generated(rng)
        base, every = pii.all_spans(text, weights)
        added = set(every) - set(base)
        gold, found, right = gold + len(want), found + len(added), right + len(want & added)
    assert right / gold >= 0.9 and right / found >= 0.9


def test_communication_matrix_has_hypergeometric_means():
    sizes, columns = [30, 50, 20], np.array([60, 25, 15])
    total = np.zeros((3, 3))
    for seed in range(2500):
        total += [sharding.matrix_row(sizes, columns, i, seed) for i in range(3)]
    assert np.abs(total / 2500 - np.outer(sizes, columns) / 100).max() < 0.25


def test_shards_state_sizes_and_law(spark):
    rows = [(i, "ä" * (i % 9) + "x") for i in range(203)] + [(900, None), (901, ""), (902, "same"), (903, "same")]
    got = sharding.shard_documents(spark.createDataFrame(rows, "doc_id long, text string").repartition(4)).toPandas()
    text = {i: (t or "").encode() for i, t in rows}
    assert sorted(got["doc_id"]) == sorted(text) and set(got["law"]) == {"rows"} and got["grown_shard"].isna().all()
    for r in got.itertuples():
        assert r.size == len(text[r.doc_id]) + 1 and r.text_crc32 == zlib.crc32(text[r.doc_id])
    counts = got.groupby("shard").size().reindex(range(8), fill_value=0)
    assert counts.max() - counts.min() <= 1


def test_pieces_hold_the_library_ids(spark):
    rng = random.Random(8)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(rng.randint(1, 9)))
    rows = [(i, " ".join(word() for _ in range(rng.choice([0, 3, 40, 500, 3000])))) for i in range(40)] + [(90, None), (91, "<|endoftext|> é 日本")]
    tok = Tokenizer.from_file(tokens.vocabulary_path("byte_bpe_50k.json"))
    ids = {i: np.array([*tok.encode(t or "", add_special_tokens=False).ids, 1], "<u4") for i, t in rows}
    got = packing.pack_documents(spark.createDataFrame(rows, "doc_id long, text string").repartition(3)).toPandas()
    assert set(got["doc_id"]) == set(ids)
    for d, g in got.groupby("doc_id"):
        at = 0
        for r in g.sort_values("start").itertuples():
            assert r.start == at and r.length > 0 and r.doc_tokens == len(ids[d])
            assert r.ids_crc32 == zlib.crc32(ids[d][at : at + r.length].tobytes())
            at += r.length
        assert at == len(ids[d])


#: Names that operators use inside or return.
CLASHING = ("__key", "__th", "__toxicity", "__i", "part", "carry", "findings", "blob", "score", "predicted", "shard", "slot", "size", "start", "spans", "class_id", "class_key", "n_links", "kept", "item_id", "sequence_id", "offset")


@pytest.fixture(scope="module")
def awkward(spark):
    """A text of a million characters, clean ones, empty ones, nulls, and columns with names from inside the operators."""
    rng = random.Random(3)
    words = ["".join(rng.choice("abcdefgh") for _ in range(rng.randint(2, 7))) for _ in range(3000)]
    long = " ".join(rng.choice(words) for _ in range(180_000))
    rows = [(0, long), (1, long + " end"), (2, "short text"), (3, None), (4, ""), (5, "mail a.b@c.org password=abcdef12"), (None, None), (6, "1" * 100_000)]
    return spark.createDataFrame([(i, t, "en", "s", len(t or ""), *(["own"] * len(CLASHING))) for i, t in rows], ", ".join(["doc_id long, text string, lang string, source string, n_chars long", *(f"{c} string" for c in CLASHING)]))


def labelled(spark):
    return spark.createDataFrame([(2, 1, 0), (5, 0, 1)], "doc_id long, quality int, toxic int")


def items(spark):
    return spark.createDataFrame([(1, "nothing of this kind stands in any of the documents at all"), (2, None)], "item_id long, text string")


@pytest.mark.parametrize(
    "operator",
    [
        lambda s, d: toxicity.score_toxicity(d, labelled(s)),
        lambda s, d: pii.find_personal_data(d),
        lambda s, d: sharding.shard_documents(d),
        lambda s, d: secrets.find_secrets(d),
        lambda s, d: binary.tokens_to_files(d),
        lambda s, d: suffixes.repeated_passages(d),
        lambda s, d: jaccard.near_duplicates(d),
    ],
    ids=["toxicity", "pii", "sharding", "secrets", "binary", "suffixes", "jaccard"],
)
def test_every_row_of_an_awkward_table_gets_one(spark, awkward, operator):
    got = sorted((r["doc_id"] is None, r["doc_id"] or 0) for r in operator(spark, awkward).select("doc_id").collect())
    assert got == [(False, i) for i in range(7)] + [(True, 0)]


def test_filters_keep_columns_of_an_awkward_table(spark, awkward):
    clean = decontamination.keep_uncontaminated(awkward, items(spark))
    assert clean.columns == awkward.columns and clean.count() == 8 and decontamination.contaminated(awkward, items(spark)).count() == 0
    for kept in (clean, jaccard.keep_one(awkward), secrets.redact(awkward), toxicity.keep_clean(awkward, labelled(spark))):
        assert kept.columns == awkward.columns
        assert kept.where(" or ".join(f"{c} <> 'own'" for c in CLASHING)).count() == 0
    assert jaccard.keep_one(awkward).where(F.col("doc_id").isin(0, 1)).count() == 1
    pieces = packing.pack_documents(awkward).toPandas()
    assert len(set(pieces["sequence_id"])) >= pieces["length"].sum() / 2048
    assert pieces["doc_id"].nunique(dropna=False) == 8

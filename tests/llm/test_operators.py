"""Corpus operators against brute force, on small rows with nulls, empties, repeats and clashing columns."""

import hashlib
import random
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from bisectorder.llm import binary, decontamination, jaccard, packing, pii, secrets, sharding, suffixes, tokens, topk, toxicity
from bisectorder.llm.common import documents_of

DOC = "doc_id long, text string, lang string, source string, n_chars long, h string, w string, block int, node string"


def docs_frame(spark, rows):
    return spark.createDataFrame([(i, t, "en", "s", len(t or ""), "x", "y", 1, "z") for i, t in rows], DOC)


def sentence(rng, n, words=None):
    words = words or ["".join(rng.choice("abcdefgh") for _ in range(rng.randint(2, 7))) for _ in range(400)]
    return " ".join(rng.choice(words) for _ in range(n))


@pytest.fixture(scope="module")
def rows():
    rng = random.Random(4)
    base = [sentence(rng, rng.randint(1, 120)) for _ in range(60)]
    shared = sentence(rng, 60)
    out = [(i, t) for i, t in enumerate(base)]
    out += [(100 + i, base[i]) for i in range(5)]
    near = base[7].split() * 3
    out += [(110, " ".join(near)), (111, " ".join([*near[:-1], "other"]))]
    out += [(120 + i, sentence(rng, 20) + " " + shared + " " + sentence(rng, 9)) for i in range(6)]
    out += [(130, None), (131, ""), (132, ""), (None, base[3]), (None, "only here " + base[4]), (9, base[9]), (9, base[9]), (140, "ab" * 400), (141, "é" * 60 + shared)]
    return out


def test_empty_tables(spark):
    d = docs_frame(spark, []).limit(0)
    labels = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    bench = spark.createDataFrame([], "item_id long, text string")
    assert toxicity.score_toxicity(d, labels).count() == 0
    assert pii.find_personal_data(d).count() == 0
    assert decontamination.contaminated(d, bench).count() == 0
    assert sharding.shard_documents(d).count() == 0
    assert secrets.find_secrets(d).count() == 0
    assert binary.tokens_to_files(d).count() == 0
    assert suffixes.repeated_passages(d).count() == 0
    assert packing.pack_documents(d).count() == 0
    assert jaccard.near_duplicates(d).count() == 0
    e = spark.createDataFrame([], "vec_id long, embedding array<float>, label int")
    assert topk.nearest(e, F.col("vec_id") % 50 == 0).count() == 0


def test_toxicity_held_out(spark):
    sf = "/root/testdata/sf0.01"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    got = toxicity.score_toxicity(docs, labels).join(labels, "doc_id").where("held_out").toPandas()
    y = got["toxic"] > 0
    assert got["predicted"][y].mean() >= 0.7
    assert got["predicted"][~y].mean() <= 0.05


def test_toxicity_spaced_and_dotted_forms():
    texts = [f"fine words number {i} here and there" for i in range(60)] + [f"you are an idiot and a moron number {i}" for i in range(30)]
    model = toxicity.fit(texts, np.array([0] * 60 + [1] * 30))
    score = toxicity.Scorer(model)
    plain, dotted, spaced, clean = score(["an idiot and a moron", "an i.d.i.o.t and a mo-ron", "i d i o t of a m o r o n", "fine words"])
    assert min(plain, dotted, spaced) > clean
    assert toxicity.fit([], np.array([])) == 0.0
    assert toxicity.fit(["a", "b"], np.array([1, 1])) == 1.0


def test_base_spans_match_plain_patterns(rows):
    rng = random.Random(9)
    email = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
    ip = re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
    card = re.compile(r"[0-9]([\x20-]?[0-9])+")
    phone = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
    for _ in range(3000):
        t = "".join(rng.choice("ab@.-+ 01259()é") for _ in range(rng.randint(0, 40)))
        want = [("email", *m.span()) for m in email.finditer(t)]
        want += [("ip", *m.span()) for m in ip.finditer(t) if all(int(x) <= 255 for x in m.group().split("."))]
        for m in card.finditer(t):
            d = re.sub(r"\D", "", m.group())
            if 16 <= len(d) <= 19 and pii.luhn(d):
                want.append(("card", *m.span()))
        want += [("phone", *m.span()) for m in phone.finditer(t) if 8 <= sum(c.isdigit() for c in m.group()) <= 15]
        assert pii.base_spans(t) == want


def test_segments_are_chosen_jointly(spark):
    w = pii.trained_weights()
    _, every = pii.all_spans("mail jo.12 at foo dot com or call (412) 555-1234 on 2020-10-11", w)
    assert [s[0] for s in every] == ["email", "phone"]
    got = pii.find_personal_data(docs_frame(spark, [(1, None), (2, ""), (3, "x.1@y.org")])).orderBy("doc_id").collect()
    assert [r["n_email"] for r in got] == [0, 0, 1] and got[2]["spans"] == "email:0:9"


@pytest.mark.parametrize(
    "base,added",
    [("190.137.223.204", "+1 (826) 555-4081"), ("170.106.47.218", "+1 (843) 555-7672"), ("10.0.0.1", "412-555-1234")],
)
def test_entities_beside_base_spans_are_found(base, added):
    w = pii.trained_weights()
    for text in (f"see {base} {added} now", f"see {added} {base} now"):
        first, every = pii.all_spans(text, w)
        assert [text[a:b] for k, a, b in first if k == "ip"] == [base]
        assert [text[a:b] for k, a, b in every if k == "phone"] == [added]


@pytest.mark.parametrize("gap", [".", "/", "  ", " - "])
def test_cards_beyond_the_base_rule_are_found(gap):
    w = pii.trained_weights()
    rng = random.Random(31)
    numbers = ["4111111111111111"]
    while len(numbers) < 20:
        n = "".join(rng.choice("0123456789") for _ in range(16))
        numbers += [n] if pii.luhn(n) else []
    for n in numbers:
        card = gap.join(n[i : i + 4] for i in range(0, 16, 4))
        text = f"paid with {card} today"
        assert [text[a:b] for k, a, b in pii.all_spans(text, w)[1] if k == "card"] == [card]
        wrong = card[:-1] + str((int(card[-1]) + 1) % 10)
        assert not [s for s in pii.all_spans(f"paid with {wrong} today", w)[1] if s[0] == "card"]


def test_decontamination_against_brute_force(spark, rows):
    rng = random.Random(12)
    items = [(i, sentence(rng, n)) for i, n in enumerate((3, 12, 25, 40))] + [(9, None), (10, "")]
    docs = [*rows, (200, sentence(rng, 30) + " " + items[2][1] + " " + sentence(rng, 5)), (201, items[3][1].upper().replace(" ", ",  ")), (202, "x " + items[0][1])]
    edited = items[3][1].split()
    edited[2] = "changed"
    docs.append((203, "q " + " ".join(edited)))
    split = lambda t: [w for w in re.split(r"[^\w]+|_", (t or "").lower()) if w]

    def grams(ws, k):
        out = {}
        for i in range(len(ws) - k + 1):
            g = tuple(ws[i : i + k])
            out[g] = out.get(g, 0) + 1
        return out

    want = set()
    for d, t in docs:
        ws = split(t)
        for item, u in items:
            iw = split(u)
            if not iw:
                continue
            k = min(5, len(iw))
            b = grams(iw, k)
            for s in range(len(ws)):
                a = grams(ws[s : s + len(iw)], k)
                both = sum(min(a[g], b[g]) for g in a if g in b)
                total = sum(a.values()) + sum(b.values()) - both
                if total and both / total >= 0.8:
                    want.add((d, item))
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = {(r["doc_id"], r["item_id"]) for r in decontamination.contaminated(docs_frame(spark, docs), bench).collect()}
    assert got == want and (200, 2) in got and (203, 3) in got


def test_decontamination_finds_shifted_passages(spark):
    """Seed shingles lie in a part that an insertion shifts and a deletion shifts back."""
    item = [f"w{i}" for i in range(100)]
    item[40:61] = [f"longest{'x' * 9}{i}" for i in range(40, 61)]
    shifted = [*item[:20], "new", "words", *item[20:90], *item[92:]]
    swapped = [*item[50:], *item[:50]]
    docs = [(1, " ".join(shifted)), (2, " ".join(["before", *shifted, "after"])), (3, " ".join(swapped))]
    bench = spark.createDataFrame([(5, " ".join(item))], "item_id long, text string")
    got = {r["doc_id"]: r for r in decontamination.contaminated(docs_frame(spark, docs), bench).collect()}
    grams = lambda ws: {tuple(ws[i : i + 5]) for i in range(96)}
    for d, start, ws in ((1, 0, shifted), (2, 1, shifted), (3, 0, swapped)):
        want = len(grams(ws) & grams(item)) / len(grams(ws) | grams(item))
        assert want >= 0.8 and got[d]["start_word"] == start and abs(got[d]["similarity"] - want) < 1e-9


def test_shards_are_exact_and_complete(spark, rows):
    d = docs_frame(spark, rows).repartition(5)
    got = sharding.shard_documents(d).toPandas()
    sizes = got.groupby("shard").size().reindex(range(8), fill_value=0)
    assert len(got) == len(rows) and sizes.max() - sizes.min() <= 1
    for _, g in got.groupby("shard"):
        assert sorted(g["slot"]) == list(range(len(g)))
    assert sorted(got["text_crc32"]) == sorted(zlib.crc32((t or "").encode()) for _, t in rows)


def test_matrix_rows_and_columns():
    sizes, columns = [5, 0, 9, 1, 20], np.array([10, 11, 14])
    rows = [sharding.matrix_row(sizes, columns, i, 3) for i in range(5)]
    assert [int(r.sum()) for r in rows] == sizes and sum(rows).tolist() == columns.tolist()


def test_secrets_against_plain_patterns(spark, rows):
    texts = ["secret=token:abcdefgh", "é API_KEY: 'abc123xyz' x", "TOKEN = abc", "AKIA" + "A" * 15, "AKIA" + "B" * 30, "f" * 23, "0" * 24 + " 12", "password=" + "a1" * 20, None, ""]
    docs = [*rows, *[(300 + i, t) for i, t in enumerate(texts)]]
    kinds = (
        ("assign", re.compile(r"(password|passwd|secret|token|api_?key)[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)", re.I | re.A), lambda m: len(m.group(2)) >= 6),
        ("access", re.compile(r"AKIA[A-Z0-9]+"), lambda m: len(m.group()) >= 20),
        ("hex", re.compile(r"[0-9a-f]+"), lambda m: len(m.group()) >= 24),
    )
    want = []
    for d, t in docs:
        found = sorted((m.start(), o, k, m.end()) for o, (k, p, ok) in enumerate(kinds) for m in p.finditer(t or "") if ok(m))
        want.append((d, ",".join(f"{k}:{a}:{b}" for a, _, k, b in found)))
    got = [(r["doc_id"], r["spans"]) for r in secrets.find_secrets(docs_frame(spark, docs)).collect()]
    order = lambda x: (x[0] is None, x)
    assert sorted(got, key=lambda x: str(x)) == sorted(want, key=lambda x: str(x)), order
    clean = {r["doc_id"]: r["text"] for r in secrets.redact(docs_frame(spark, docs)).where("doc_id >= 300").collect()}
    assert clean[302] == "TOKEN = abc" and "abc123xyz" not in clean[301] and clean[307] == "[SECRET]" and clean[308] is None


def test_secrets_with_very_many_matches_and_clashing_names(spark):
    text = "x password=abcdef12 " * 5000 + "AKIA" + "Z" * 20
    df = spark.createDataFrame([(1, text, "own", "kept"), (2, "plain", "own", "kept")], "doc_id long, text string, findings string, blob string")
    row = {r["doc_id"]: r for r in secrets.find_secrets(df).collect()}
    assert row[1]["n_assign"] == 5000 and row[1]["n_access"] == 1 and row[1]["spans"].startswith("assign:2:19,assign:22:39,")
    assert row[1]["spans"].endswith(f"access:{len(text) - 24}:{len(text)}") and row[2]["spans"] == ""
    clean = {r["doc_id"]: r for r in secrets.redact(df).collect()}
    assert clean[1]["text"] == "x [SECRET] " * 5000 + "[SECRET]" and clean[1]["findings"] == "own" and clean[2]["blob"] == "kept"
    found, _ = secrets.scan_versions(df, "text")
    assert found.columns == ["doc_id", "text", "blob", "findings"]


def test_very_long_digit_runs():
    assert pii.base_spans("1" * 6000 + ".1.2.3") == [] and pii.base_spans("0" * 6000 + "1.1.2.3") == [("ip", 0, 6007)]


def test_draws_beyond_the_generators_limit(monkeypatch):
    rng = np.random.default_rng(4)
    assert int(sharding.drawn(rng, np.array([3 * 10**9, 10**9, 5]), 2 * 10**9).sum()) == 2 * 10**9
    monkeypatch.setattr(sharding, "LARGEST_DRAW", 10)
    got = np.array([sharding.two_colours(rng, 40, 60, 30) for _ in range(4000)])
    assert abs(got.mean() - 12) < 0.2 and abs(got.var() - 30 * 0.4 * 0.6 * 70 / 99) < 0.5
    rows = [sharding.matrix_row([30, 50, 20], np.array([60, 40]), i, 3) for i in range(3)]
    assert [int(r.sum()) for r in rows] == [30, 50, 20] and sum(rows).tolist() == [60, 40]


def test_queries_that_share_an_id_are_all_searched(spark):
    rows = [(50, [1.0, 0.0]), (50, [0.0, 1.0]), (1, [3.0, 0.0]), (2, [0.0, 4.0])]
    got = topk.nearest(spark.createDataFrame(rows, "vec_id long, embedding array<float>"), F.col("vec_id") % 50 == 0, 2).orderBy("rank").collect()
    assert [(r["vec_id"], r["score"]) for r in got] == [(2, 4 * 65536), (1, 3 * 65536)]


def test_ledger_scans_only_what_is_new(spark):
    one = spark.createDataFrame([("a", 1, "token=abcdef"), ("b", 1, "clean")], "path string, version int, text string")
    _, ledger = secrets.scan_versions(one, "text")
    assert ledger.count() == 6
    two = spark.createDataFrame([("c", 1, "token=abcdef"), ("b", 2, "password=abcdef")], "path string, version int, text string")
    found, fresh = secrets.scan_versions(two, "text", ledger)
    assert fresh.select("blob").distinct().count() == 1
    assert {r["path"]: len(r["findings"]) for r in found.collect()} == {"c": 1, "b": 1}
    newer = (secrets.Rule("assign", 2, secrets.RULES[0].pattern, 2, 6), *secrets.RULES[1:])
    assert secrets.scan_versions(one, "text", ledger, newer)[1].count() == 2


def library_ids(texts, name, end):
    tok = Tokenizer.from_file(tokens.vocabulary_path(name))
    return [[*e.ids, end] for e in tok.encode_batch([t or "" for t in texts], add_special_tokens=False)]


ODD = ["", " ", "  a", "a  b", "   x y  ", "foo\n bar \n\n z\t q", "a \n \n b", "<|endoftext|> x", "ẞtraße ÅNGSTRÖM İi Σας", "日本語 テキスト", "it's we'll DON'T", "1234 5 67", "a b   c", "x" * 300, "tab\tsep", "ﬁ ½ ²"]
ODD += ["a'sb 's ''s 'sa 're x'res \n's", "I'LL I'll 'l", "é'sé", "\u3000 a \u00a0 b", "a\u0301 e\u0301", "\u00d7\u00f7 a\u00d7b", "A<|ENDOFTEXT|>b<|endoftext|>c<|startoftext|>", "\x0b\x0c \x1c a\x00b", "\u2026 x \u2026 y\u2014z"]


@pytest.mark.parametrize("name", ["word_bpe_49k.json", "byte_bpe_50k.json"])
def test_pieces_give_the_library_ids(name):
    rng = random.Random(6)
    texts = ODD + ["".join(rng.choice("ab \n\té.,'1stmrel<|\u2026\u00a0\u00d7") for _ in range(rng.randint(0, 30))) for _ in range(4000)]
    ids, sizes = tokens.PieceTokenizer(name, name.startswith("byte")).encode(texts)
    want = [x[:-1] for x in library_ids(texts, name, 0)]
    assert sizes.tolist() == [len(x) for x in want]
    assert ids.tolist() == [i for x in want for i in x]


def test_token_files_round_trip(spark, rows):
    got = sorted(((r["start"], r["doc_id"], r["n_tokens"], r["ids_crc32"]) for r in binary.tokens_to_files(docs_frame(spark, rows).repartition(3)).collect()), key=lambda x: x[0])
    ids = library_ids([t for _, t in rows], "word_bpe_49k.json", 2)
    want = sorted((zlib.crc32(np.array(x, "<u4").tobytes()), len(x)) for x in ids)
    assert sorted((c, n) for _, _, n, c in got) == want
    at = 0
    for start, _, n, _ in got:
        assert start == at
        at += n
    names = [d for _, d, _, _ in got]
    known = [d for d in names if d is not None]
    assert known == sorted(known) and names[: len(names) - len(known)] == [None] * (len(names) - len(known))


def test_rans_blocks_checkpoints_and_damage():
    rng = np.random.default_rng(1)
    ids = np.minimum(rng.geometric(0.01, 1_200_000), 40_000).astype(np.uint32)
    table = binary.Table(binary.frequencies(ids))
    raw = binary.write_block([1, None], np.array([700_000, 500_000]), ids, table)
    names, sizes, back = binary.read_block(raw, table)
    assert names == [1, None] and (back == ids).all() and sizes.sum() == len(ids)
    at = binary.CHECKPOINT_STEPS * binary.LANES
    assert (binary.read_block(raw, table, 1)[2] == ids[at:]).all()
    assert len(raw) < 2 * len(ids)
    with pytest.raises(ValueError):
        binary.read_block(raw[:50] + bytes([raw[50] ^ 1]) + raw[51:], table)
    one = np.array([5], np.uint32)
    t1 = binary.Table.read(binary.pack_table(binary.frequencies(one)))
    assert binary.read_block(binary.write_block([0], np.array([1]), one, t1), t1)[2].tolist() == [5]


def brute_repeats(rows, length=50):
    texts = [((t or "").encode(), i if i is not None else 2**63 - 1) for i, t in rows]
    least = {}
    for b, d in texts:
        for i in range(len(b) - length + 1):
            k = b[i : i + length]
            least[k] = min(least.get(k, d), d)
    out = []
    for b, d in texts:
        cover = np.zeros(len(b) + 1, bool)
        for i in range(len(b) - length + 1):
            if least[b[i : i + length]] < d:
                cover[i : i + length] = True
        cover = cover[: len(b)]
        kept = bytes(np.frombuffer(b, np.uint8)[~cover]) if len(b) else b
        spans = int(np.sum(np.diff(np.concatenate([[0], cover.astype(int)])) == 1))
        out.append((d, len(b), int(cover.sum()), spans, hashlib.sha256(kept).hexdigest()))
    return sorted(out)


def test_repeated_passages_against_brute_force(spark, rows):
    rng = random.Random(8)
    more = list(rows)
    passage = sentence(rng, 40)
    for i in range(12):
        cut = rng.randint(0, 60)
        more.append((400 - i, sentence(rng, 6) + passage[cut : cut + rng.randint(45, 130)] + sentence(rng, 5)))
    more += [(500, "a" * 130), (501, "b" + "a" * 120), (502, "ab" * 70), (503, "ü" * 40), (504, "x" + "ü" * 40), (505, passage[:50]), (506, passage[:49])]
    got = sorted((r["doc_id"] if r["doc_id"] is not None else 2**63 - 1, r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in suffixes.repeated_passages(docs_frame(spark, more)).collect())
    assert got == brute_repeats(more)


def test_deep_shallow_sorting():
    rng = random.Random(1)
    for trial in range(20):
        n, width = rng.randint(1, 300), rng.randint(1, 70)
        rows = np.array([[rng.choice((97, 98)) for _ in range(width)] for _ in range(n)], np.uint8)
        if trial % 2:
            rows[:, : width // 2] = 97
        order, group = suffixes.deep_shallow_order(rows)
        plain = [r.tobytes() for r in rows]
        assert [plain[i] for i in order] == sorted(plain)
        assert int(group[-1]) + 1 == len(set(plain))


def test_packing_is_exact_and_tight(spark, rows):
    got = packing.pack_documents(docs_frame(spark, rows)).toPandas()
    ids = library_ids([t for _, t in rows], "byte_bpe_50k.json", 1)
    assert got["length"].sum() == sum(map(len, ids))
    for _, g in got.groupby("sequence_id"):
        g = g.sort_values("offset")
        assert g["offset"].tolist() == [0, *np.cumsum(g["length"])[:-1]] and g["length"].sum() <= 2048
    windows = packing.pack_lengths([5000, 1, 2047, 3, 900, 1148, 700, 700, 700], 2048)
    assert len(windows) == -(-sum([5000, 1, 2047, 3, 900, 1148, 700, 700, 700]) // 2048)
    cover = sorted((d, s + k) for w in windows for d, s, n in w for k in range(n))
    assert cover == [(d, k) for d, n in enumerate([5000, 1, 2047, 3, 900, 1148, 700, 700, 700]) for k in range(n)]
    assert packing.best_fill({7: 3, 5: 2}, 17) == {7: 1, 5: 2}


def test_topk_against_brute_force(spark):
    rng = random.Random(3)
    rows = [(i, [rng.gauss(0, 1) for _ in range(16)], i % 3) for i in range(0, 400)]
    rows += [(500, rows[7][1], 0), (550, None, 0), (600, [1.0] * 15 + [None], 0), (650, [float("nan")] * 16, 0), (700, [1.0, 2.0], 0), (750, [1.0, 2.5], 0), (None, rows[3][1], 0), (7, rows[7][1], 1)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").repartition(3)
    valid = [(i, [int(np.floor(256 * float(np.float32(x)))) for x in v]) for i, v, _ in rows if i is not None and v is not None and all(x is not None and np.isfinite(x) for x in v)]
    want = set()
    for q in {i for i, _ in valid if i % 50 == 0}:
        v = next(v for i, v in valid if i == q)
        best = sorted((-sum(a * b for a, b in zip(v, u, strict=True)), i) for i, u in valid if i != q and len(u) == len(v))[:5]
        want |= {(q, r + 1, i, -s) for r, (s, i) in enumerate(best)}
    got = {tuple(r) for r in topk.nearest(df, F.col("vec_id") % 50 == 0, 5).select("query_id", "rank", "vec_id", "score").collect()}
    assert got == want


def brute_classes(rows):
    sets = []
    for _, t in rows:
        ws = [w for w in re.split(r"[^\w]+|_", (t or "").lower()) if w]
        sets.append({tuple(ws[i : i + 5]) for i in range(len(ws) - 4)} if len(ws) >= 5 else {tuple(ws)} if ws else set())
    n = len(rows)
    root, links = list(range(n)), [0] * n

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(n):
        for j in range(i):
            u = len(sets[i] | sets[j])
            if (u == 0) or len(sets[i] & sets[j]) / u >= 0.8:
                links[i] += 1
                links[j] += 1
                root[find(i)] = find(j)
    groups = {}
    for i in range(n):
        groups.setdefault(find(i), []).append(rows[i][0])
    least = {k: min((x for x in v if x is not None), default=None) for k, v in groups.items()}
    return sorted(((rows[i][0], least[find(i)], links[i]) for i in range(n)), key=str)


def test_near_duplicates_against_brute_force(spark, rows, monkeypatch):
    rng = random.Random(21)
    more = list(rows)
    base = sentence(rng, 150).split()
    for i in range(40):
        own = list(base)
        own[rng.randrange(len(own))] = f"w{i}"
        more.append((600 + i, " ".join(own)))
    got = sorted((tuple(r) for r in jaccard.near_duplicates(docs_frame(spark, more)).collect()), key=str)
    assert got == brute_classes(more)
    kept = jaccard.keep_one(docs_frame(spark, more)).collect()
    assert len(kept) == len({r["class_key"] for r in jaccard.classes(docs_frame(spark, more)).collect()})


def test_prefixes_are_shortened_until_nothing_is_added():
    assert jaccard.chance_of_meeting(5) >= jaccard.RECALL > jaccard.chance_of_meeting(6) >= jaccard.RECALL_FLOOR
    assert jaccard.matching_depth({8: 10_000}) == 6  # deeper levels do not give the floor
    assert jaccard.matching_depth({8: 100, 6: 30}) == 5  # a level that adds pairs is followed by another
    assert jaccard.matching_depth({}) == 6
    labels = np.array([[1, 2, 3, 4, 5, 6, 7, 8], [1, 2, 3, 9, 5, 6, 7, 8], [1, 2, 3, 9, 5, 6, 7, 8], [0, 2, 3, 9, 5, 6, 7, 8]], ">u4")
    assert jaccard.shared_prefix(labels.view(np.uint8)).tolist() == [0, 3, 8, 0]


def test_forest_recall_at_the_threshold(spark):
    """Pairs of similarity just above 0.8, many partitions: nearly all are linked."""
    rng = random.Random(77)
    docs = []
    for i in range(300):
        ws = [f"v{i}x{j}" for j in range(104)]
        other = list(ws)
        other[rng.randrange(10, 40)] = other[rng.randrange(60, 90)] = "changed"  # 10 of 100 shingles on either side: 90 / 110
        docs += [(2 * i, " ".join(ws)), (2 * i + 1, " ".join(other))]
    got = jaccard.near_duplicates(docs_frame(spark, docs).repartition(3)).where("n_links = 1").count()
    assert got >= 598


def test_blocks_of_a_component_count_each_pair_once():
    rng = np.random.default_rng(2)
    sets = [np.unique(np.concatenate([np.arange(60), rng.integers(100, 130, 4)])).astype(np.uint64) for _ in range(20)]
    names, mult = [f"{i:02d}" for i in range(20)], np.arange(1, 21)
    whole, _ = jaccard.compare(names, mult, sets, np.zeros(20, int))
    side = np.arange(20) % 2
    parts = np.zeros(20, int)
    for pick in (side == 0, side == 1):
        at = np.nonzero(pick)[0]
        parts[at] += jaccard.compare([names[i] for i in at], mult[at], [sets[i] for i in at], np.zeros(len(at), int))[0]
    parts += jaccard.compare(names, mult, sets, side)[0]
    assert parts.tolist() == whole.tolist()


def test_documents_of_ignores_other_columns(spark):
    assert documents_of(docs_frame(spark, [(1, None)])).collect()[0]["text"] == ""

"""Operators against brute force, with nulls, empties, repeated rows and clashing columns."""

import hashlib
import itertools
import random
import re
import struct
import zlib
from collections import Counter

import numpy as np
from neardup import _tokenizer_assets as P
import pyarrow as pa
import pytest
import tiktoken

from neardup.llm import bpe, context_tree, minhash, mixing, phrases, privacy, quality, shards, topk, toxicity, unigram
from neardup.llm import queries as op_queries

WORD = re.compile("[^\x20\x09-\x0d]+")
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, shard int, epoch int, score double"


def docs(spark, rows):
    return spark.createDataFrame([(i, t, None, s, len(t or ""), None, None, None) for i, t, s in rows], SCHEMA)


def corpus(n=60, seed=1):
    rng = random.Random(seed)
    vocabulary = ["".join(rng.choice("abcdeéßñ") for _ in range(rng.randrange(2, 7))) for _ in range(80)]
    texts = [" ".join(rng.choice(vocabulary) for _ in range(rng.randrange(1, 120))) for _ in range(n)]
    near = []
    for t in texts[:20]:
        w = t.split()
        w[rng.randrange(len(w))] = "changed"
        near.append(" ".join(w))
    every = texts + near + texts[:10] + [None, "", "   \n", "one", "Two  words", "x" * 3000, "la " * 5000]
    return [(i, t, ["a", "b", None][i % 3]) for i, t in enumerate(every)]


def files(spark, tmp_path, rows):
    docs(spark, rows).repartition(3).write.parquet(str(tmp_path / "d"))
    return spark.read.parquet(str(tmp_path / "d"))


def shingles(text):
    w = WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())


def test_near_duplicates(spark):
    rows = corpus() + [(3, corpus()[3][1], "a")]
    sets = [(i, shingles(t)) for i, t, _ in rows]
    label = list(range(len(sets)))
    for a in range(len(sets)):
        for b in range(a):
            x, y = sets[a][1], sets[b][1]
            if x and y and 100 * len(x & y) >= 75 * len(x | y):
                p, q = label[a], label[b]
                label = [min(p, q) if v in (p, q) else v for v in label]
    least = {}
    for (i, _), c in zip(sets, label):
        least[c] = min(i, least.get(c, i))
    want = sorted((i, len(s), least[c], i == least[c]) for (i, s), c in zip(sets, label))
    got = sorted(tuple(r)[:4] for r in minhash.near_duplicates(docs(spark, rows)).collect())
    assert got == want
    kept = sorted(r["doc_id"] for r in minhash.representatives(docs(spark, rows)).collect())
    assert kept == sorted({i for i, _, c, k in want if k})
    assert minhash.near_duplicates(docs(spark, rows).limit(0)).count() == 0


def test_hot_group_of_near_copies(spark):
    base = [f"w{i}" for i in range(150)]
    rows = []
    for i in range(120):
        w = list(base)
        w[i % 150] = f"changed{i}"
        rows.append((i, " ".join(w), "a"))
    got = {r["component_id"] for r in minhash.near_duplicates(docs(spark, rows)).collect()}
    assert got == {0}


PERSONAL = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
    "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}


def valid(kind, found):
    digits = re.sub("[^0-9]", "", found)
    if kind == "ip":
        return all(int(x) <= 255 for x in found.split("."))
    if kind == "card":
        luhn = sum(sum(divmod(int(c) * (1 + k % 2), 10)) for k, c in enumerate(reversed(digits)))
        return 16 <= len(digits) <= 19 and luhn % 10 == 0
    return kind == "email" or 8 <= len(digits) <= 15


def test_parity_marks_lose_no_link(spark):
    rng = np.random.default_rng(3)
    pool = rng.integers(1, 1 << 63, 6000, dtype=np.uint64)
    sets, wanted, rows = [], set(), []
    for k in range(60):
        size, start = int(rng.choice([1, 2, 7, 40, 900, 3000])), int(rng.integers(0, 40))
        sets.append(np.unique(rng.choice(pool[start : start + size + size // 5 + 1], size, replace=False)))
    at = np.concatenate(([0], np.cumsum([len(x) for x in sets])))
    found = minhash.marks(np.concatenate(sets), at)
    for a, b in itertools.combinations(range(len(sets)), 2):
        common = len(np.intersect1d(sets[a], sets[b]))
        differ = sum(int(x).bit_count() for x in found[a] ^ found[b])
        assert differ <= len(sets[a]) + len(sets[b]) - 2 * common
        rows.append((a, b))
        if 100 * common >= 75 * (len(sets[a]) + len(sets[b]) - common):
            wanted.add((a, b))
    schema = f"cid long, n long, mark struct<{', '.join(f'w{k}: long' for k in range(minhash.MARK_WORDS))}>"
    bounds = spark.createDataFrame([(k, len(x), tuple(found[k].view(np.int64).tolist())) for k, x in enumerate(sets)], schema)
    hopeful = {tuple(r) for r in minhash._hopeful(spark.createDataFrame(rows, "lo long, hi long"), bounds, 75).collect()}
    assert wanted and wanted <= hopeful and len(hopeful) < len(rows) // 2


def test_personal_data(spark):
    texts = ["mail a.b@c-d.org, b@x.y_z@q.rs 10.0.0.255 10.0.0.256 1.2.3.4.5", "Ü +1 (555) 010-9999 4111 1111 1111 1111 4111-1111-1111-1112", None, "", "+12 9@", "0001.02.3.4", "4" * 40, "a" * 20000 + "@", "1" * 20000]
    texts += [f"note {k} about zyzzyva near jane@corp.example today {'abcdefgh'[k]}{'abcdefgh'[k] * 5}" for k in range(5)] + ["pay 4111 1111 1111 1111."]
    found = privacy.find_personal_data(docs(spark, [(i, t, "a") for i, t in enumerate(texts)]))
    got = {r["doc_id"]: r for r in privacy.digest(found).collect()}
    for i, t in enumerate(texts):
        want = ",".join(f"{k}:{m.start()}:{m.end()}" for k, p in PERSONAL.items() for m in re.finditer(p, t or "") if valid(k, m[0]))
        assert got[i]["base_sha256"] == hashlib.sha256(want.encode()).hexdigest() and got[i]["spans"].startswith(want)
    assert got[2]["base_sha256"] == hashlib.sha256(b"").hexdigest() and got[3]["spans"] == ""
    assert got[0]["n_email"] == 3 and got[0]["n_ip"] == 2 and got[14]["n_card"] == 1 and got[5]["n_ip"] == 1 and got[6]["n_card"] == 0
    assert all("term" in got[i]["spans"] for i in range(9, 14))
    clean = {r["doc_id"]: r["text"] for r in privacy.sanitise(docs(spark, [(i, t, "a") for i, t in enumerate(texts)])).collect()}
    assert clean[2] is None and "zyzzyva" not in clean[9] and "[EMAIL]" in clean[9]


def test_shards(spark):
    rows = corpus() + corpus()[:5]
    got = shards.shuffle_into_shards(shards.measured(docs(spark, rows)), ["doc_id", "text_crc32", "size"], 7).collect()
    by = {}
    for r in got:
        by.setdefault(r["shard"], []).append(r["slot"])
    sizes = [len(v) for v in by.values()]
    assert sum(sizes) == len(rows) and max(sizes) - min(sizes) <= 1 and all(sorted(v) == list(range(len(v))) for v in by.values())
    crc = {i: zlib.crc32((t or "").encode()) for i, t, _ in rows}
    assert all(r["text_crc32"] == crc[r["doc_id"]] for r in got)
    m = shards.communication_matrix([5, 0, 11, 4], 3, 1)
    assert m.sum(1).tolist() == [5, 0, 11, 4] and sorted(m.sum(0).tolist()) == [6, 7, 7]


def test_phrases(spark):
    rows = corpus()
    got = {r["doc_id"]: r for r in phrases.compare_with_edits(docs(spark, rows), 40).collect()}
    order = sorted(rows, reverse=True, key=lambda r: r[0])
    for k, (i, t, _) in enumerate(order):
        t, nxt = t or "", order[(k + 1) % len(order)][1] or ""
        half = len(t) // 2
        edited = t[: len(t) - half] + nxt[:half]
        assert got[i]["edited_sha256"] == hashlib.sha256(edited.encode()).hexdigest() and got[i]["n_chars"] == len(t)
        assert got[i]["edited_fingerprint"] == phrases.to_text(phrases._of(edited)[2])
    assert phrases.compare_with_edits(docs(spark, rows[:1])).first()["near_next"] == 1.0


def test_bpe(spark, tmp_path):
    rows = corpus() + [(900, "a  b\n\n c'll 12 　 x\x1c \U0001f600", "a"), (900, "a  b", "a")]
    path = P.path("byte_bpe_50k.tiktoken")
    encoder = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=bpe.read_ranks(path), special_tokens={})
    out = bpe.decode(bpe.encode(files(spark, tmp_path, rows), path, P.PATTERN, chunk_bytes=5000, chunk_words=300), path).collect()
    want = sorted((i, struct.pack(f"<{len(e)}I", *e), (t or "").encode()) for i, t, _ in rows for e in [encoder.encode_ordinary(t or "")])
    assert sorted((r["doc_id"], bytes(r["ids"]), bytes(r["decoded"])) for r in out) == want


def test_language_model(spark, tmp_path):
    rows = corpus()
    df = files(spark, tmp_path, rows)
    tree = context_tree.train(df)
    scored = {r["doc_id"]: r for r in context_tree.score(df, tree, ["doc_id"]).collect()}
    assert all(r["bits"] > 0 for r in scored.values()) and scored[90]["n_tokens"] == 1
    import numpy as np

    every = np.arange(256, dtype=np.uint64) | np.uint64(0x6162636420 << 8)
    assert (2.0 ** -tree.code_lengths(every)).sum() == pytest.approx(1.0)
    base = unigram.unigram_scores(df.selectExpr("doc_id", "text", "doc_id % 2 = 0 as train"), "train", ["doc_id"], chunk_bytes=4000).collect()
    from collections import Counter
    from math import log10

    words = {i: WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), t or "")) + [None] for i, t, _ in rows}
    c = Counter(x for i, w in words.items() if i % 2 == 0 for x in w)
    seen = sum(c.values()) + len(c) + 1
    for r in base:
        w = words[r["doc_id"]]
        assert r["base_score"] == pytest.approx(sum(log10((c[x] + 1) / seen) for x in w)) and r["n_known"] == sum(c[x] > 0 for x in w) and r["train_tokens"] == sum(c.values())


def test_mixing(spark):
    rows = [(i, "w " * (1 + i % 5), "big" if i % 4 else None) for i in range(400)]
    out = mixing.mix(docs(spark, rows)).collect()
    seen = {}
    for r in out:
        seen.setdefault(r["doc_id"], []).append(r["epoch"])
    assert set(seen) == set(range(400)) and all(sorted(v) == list(range(len(v))) and len(v) <= 2 for v in seen.values())
    w = mixing.tempered([0.7, 0.2, 0.1], mixing.solve([0.7, 0.2, 0.1], "entropy", 1.4))
    assert mixing.entropy(w) == pytest.approx(1.4, abs=1e-6)
    assert mixing.mix(docs(spark, rows).limit(0)).count() == 0


def test_classifiers(spark):
    rng = random.Random(8)
    rows, labels = [], []
    for i in range(300):
        bad, rude = i % 4 == 0, i % 3 == 0
        w = [rng.choice(["stone", "river", "cloud", "green", "walks"]) for _ in range(60)]
        w = ["NOISE!!"] * 60 if bad else w
        if rude:
            w[rng.randrange(60)] = rng.choice(["blorgface", "1d10t", "blorghead"])
        rows.append((i, " ".join(w), "a"))
        labels.append((i, int(not bad), int(rude)))
    rows += [(1000, None, "a"), (1001, "", "a")]
    df, lab = docs(spark, rows), spark.createDataFrame(labels, "doc_id long, quality int, toxic int")
    q = {r["doc_id"]: r["score"] for r in quality.score(df, quality.learn(df, lab.where("doc_id < 200")), ["doc_id"]).collect()}
    assert sum((q[i] >= 0.5) == bool(g) for i, g, _ in labels[200:]) >= 95 and 0 <= q[1000] <= 1
    t = {r["doc_id"]: r["score"] for r in toxicity.score(df, toxicity.learn(df, lab.where("doc_id < 200")), ["doc_id"]).collect()}
    assert sum((t[i] >= 0.5) == bool(x) for i, _, x in labels[200:]) >= 95 and 0 <= t[1001] < 0.5
    assert toxicity.learn(df, lab.limit(0)).score("you idi0t") > toxicity.Lexicon({}).score("x")


def test_top_k(spark):
    rng = random.Random(3)
    rows = [(i, [rng.uniform(-1, 1) for _ in range(4)]) for i in range(90)] + [(100, None), (120, [1.0, None, 0.0, 0.0]), (140, [float("nan")] * 4), (7, [0.5] * 4)]
    v = topk.quantised(spark.createDataFrame(rows, "vec_id long, embedding array<float>"), "vec_id", "embedding")
    data = [(r["vec_id"], [int(x) for x in r["v"]]) for r in v.collect()]
    got = [tuple(r) for r in topk.top_k(v, v.where("vec_id % 20 = 0"), 5).collect()]
    want = []
    for q, a in data:
        if q % 20 == 0:
            best = sorted((-sum(x * y for x, y in zip(a, b)), c) for c, b in data if c != q)[:5]
            want += [(q, n + 1, c, -s) for n, (s, c) in enumerate(best)]
    assert sorted(got) == sorted(want)


def test_tree_does_not_depend_on_block_size(monkeypatch):
    """Node lookups and code lengths are alike for any number of nodes or grams worked on at once."""
    data = np.frombuffer(("some words come again and some words do not " * 30).encode(), np.uint8)
    stream, at, _ = context_tree.coded(data, np.array([0, 700, len(data)]))
    gram, n = np.unique(context_tree.grams(stream, at), return_counts=True)
    cells = []
    for d in range(context_tree.DEPTH + 1):
        key, m = context_tree._sum_by(gram & np.uint64((1 << 8 * (d + 1)) - 1), n)
        cells.append((key >> np.uint64(8), (key & np.uint64(255)).astype(np.int64), m))
    asked = np.concatenate((gram, gram + np.uint64(1)))
    found = []
    for block in (7, 1 << 16):
        monkeypatch.setattr(context_tree, "AT_ONCE", block)
        tree = context_tree.build(cells)
        assert (tree.find(tree.keys) == np.arange(len(tree.keys))).all()
        found.append(tree.code_lengths(asked))
    assert np.array_equal(*found)
    assert found[0][: len(gram)].mean() < found[0][len(gram) :].mean()
    assert len(tree.code_lengths(gram[:0])) == 0


def test_no_context_is_cut(spark, tmp_path):
    """The distributed model codes a text as the whole tree of all contexts does, over any chunks."""
    rng = random.Random(5)
    texts = [" ".join("".join(rng.choice("abcdefghijklmnop") for _ in range(5)) for _ in range(400)) for _ in range(60)]
    rows = [(i, t, "a") for i, t in enumerate([*texts, *texts[:30], None])]
    df = files(spark, tmp_path, rows)
    joined = "\n".join(t or "" for _, t, _ in rows)
    at = np.concatenate(([0], np.cumsum([len(t or "") + 1 for _, t, _ in rows])))
    at[-1] -= 1
    stream, where, _ = context_tree.coded(np.frombuffer(joined.encode(), np.uint8), at)
    every = context_tree.grams(stream, where)
    gram, n = np.unique(every, return_counts=True)
    cells = []
    for d in range(context_tree.DEPTH + 1):
        key, m = context_tree._sum_by(gram & np.uint64((1 << 8 * (d + 1)) - 1), n)
        cells.append((key >> np.uint64(8), (key & np.uint64(255)).astype(np.int64), m))
    bits = context_tree.build(cells).code_lengths(every)
    want = {i: bits[a:b].sum() for (i, *_), a, b in zip(rows, where[:-1], where[1:])}
    model = context_tree.train(df)
    kept = [k for r in model.runs.collect() for k in context_tree.unvarint(np.frombuffer(r["n"], np.uint8)).tolist()]
    assert len(kept) == len(gram) and sum(kept) == len(every)
    for size in (3000, 1 << 24):
        got = {r["doc_id"]: r["bits"] for r in context_tree.score(df, model, ["doc_id"], chunk_bytes=size).collect()}
        assert got == pytest.approx(want, rel=1e-5)


def test_terms_of_a_value_that_stands_once(spark):
    """No repeated value: terms of its text alone go, far from it too, common ones and base spans stay."""
    far = "common " * 60
    texts = [f"qwyx {far} mail jo.quux@corp.example", f"{far} mail", f"{far} vlorp", f"qwyx {far} mail jo.quux@corp.example", f"card {far} mail ab@corp.example vlorp", f"{far} vlorp mail"]
    rows = docs(spark, [(i, t, "a") for i, t in enumerate(texts)])
    clean = {r["doc_id"]: r["text"] for r in privacy.sanitise(rows).collect()}
    assert clean[0] == clean[3] == f" {far} mail [EMAIL]"
    assert clean[4] == f" {far} mail [EMAIL] vlorp" and all(clean[i] == texts[i] for i in (1, 2, 5))


def test_representatives_are_rows(spark):
    """Repeated and null ids: the decision falls on a row's own text; wordless rows stay."""
    rng = random.Random(12)
    a, b, c, d = (" ".join(f"w{rng.randrange(10**6)}" for _ in range(40)) for _ in range(4))
    rows = [(3, a, "x"), (5, a, "x"), (5, b, "x"), (None, a, "x"), (None, c, "x"), (None, c, "x"), (7, d, "x"), (7, d, "x"), (9, " ", "x"), (9, " ", "x"), (None, None, "x")]
    got = [(r["doc_id"], r["text"]) for r in minhash.representatives(docs(spark, rows)).collect()]
    key = lambda r: (str(r[0]), str(r[1]))
    assert sorted(got, key=key) == sorted([(3, a), (5, b), (None, c), (7, d), (9, " "), (9, " "), (None, None)], key=key)


def test_phrases_of_a_long_text_are_all_new():
    """The dictionary grows to the text's end, so no phrase but the last one comes twice."""
    data = np.random.default_rng(3).integers(0, 256, 3_600_000, dtype=np.uint8).tobytes()
    ends = phrases.parse(data, 0, set())
    found = [data[a:b] for a, b in zip([0, *ends[:-1]], ends)]
    assert len(found) > 1 << 20 and len(set(found)) >= len(found) - 1


RESERVED = ["score", "row", "text_", "t", "c0", "c1", "id", "h1", "h2", "t1", "_text", "_h1", "_id", "_source", "_block", "_gone", "k0", "new", "n_tokens", "slot", "_slot", "cid", "label"]


def reserved(spark, rows):
    """Documents with further columns, named like the operators' helpers, that hold their own name."""
    schema = "doc_id long, text string, source string, n_chars long, " + ", ".join(f"`{c}` string" for c in RESERVED)
    return spark.createDataFrame([(i, t, s, len(t or ""), *RESERVED) for i, t, s in rows], schema)


def untouched(rows, but=()):
    return all(r[c] == c for r in rows for c in RESERVED if c not in but)


def test_clashing_names_and_empty_tables(spark):
    given = [(1, "one two three four five six mail a@b.cd", "x"), (2, "", None), (None, None, "x"), (4, "you idiot, stupid moron", "x")]
    lexicon = toxicity.Lexicon({f" {w} ": x for w, x in toxicity.SEEDS.items()})
    for rows in (given, []):
        df = reserved(spark, rows)
        kept = toxicity.accepted(df, lexicon).collect()
        assert untouched(kept) and len(kept) == (3 if rows else 0)
        scored = toxicity.score(df, lexicon, df.columns).collect()
        assert untouched(scored, ["score"]) and len(scored) == len(rows) and all(0 <= r["score"] <= 1 for r in scored)
        model = quality.learn(df, spark.createDataFrame([], "doc_id long, quality int"))
        assert untouched(quality.score(df, model, df.columns).collect(), ["score"])
        assert untouched(minhash.representatives(df).collect()) and minhash.representatives(df).columns == df.columns
        clean = privacy.sanitise(df)
        assert clean.columns == df.columns and untouched(clean.collect()) and clean.count() == len(rows)
        mixed = mixing.mix(df).collect()
        assert untouched(mixed, ["n_tokens"]) and {r["doc_id"] for r in mixed} == {i for i, *_ in rows}
        dealt = shards.shuffle_into_shards(df, ["doc_id", "text"], 3).collect()
        assert untouched(dealt, ["slot"]) and len(dealt) == len(rows)
        assert phrases.compare_with_edits(df).count() == len(rows)
        path = P.path("byte_bpe_50k.tiktoken")
        assert bpe.encode(df, path, P.PATTERN).count() == len(rows)
        base = unigram.unigram_scores(df.selectExpr("doc_id", "text", "doc_id = 1 as train"), "train", ["doc_id"])
        assert base.count() == len(rows)
    empty = context_tree.train(reserved(spark, []))
    bits = context_tree.score(reserved(spark, given), empty, ["doc_id"]).collect()
    assert all(r["bits"] == 8 * r["coded_bytes"] for r in bits) and len(bits) == 4
    assert context_tree.score(reserved(spark, []), context_tree.train(reserved(spark, given)), ["doc_id"]).count() == 0


def test_encoding_of_an_input_that_is_read_in_another_order_each_time(spark, tmp_path):
    rows = corpus()

    def shuffled(batches):
        import pyarrow as pa

        table = pa.Table.from_batches(batches)
        yield from table.take(pa.array(np.random.default_rng().permutation(len(table)))).to_batches()

    df = files(spark, tmp_path, rows).select("doc_id", "text").mapInArrow(shuffled, "doc_id long, text string")
    path = P.path("byte_bpe_50k.tiktoken")
    encoder = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=bpe.read_ranks(path), special_tokens={})
    want = sorted((i, struct.pack(f"<{len(e)}I", *e)) for i, t, _ in rows for e in [encoder.encode_ordinary(t or "")])
    assert sorted((r["doc_id"], bytes(r["ids"])) for r in bpe.encode(df, path, P.PATTERN, chunk_bytes=5000).collect()) == want


def test_merges_equal_the_reference_encoder():
    ranks = bpe.read_ranks(P.path("byte_bpe_50k.tiktoken"))
    encoder = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})
    rng = random.Random(1)
    words = ["".join(rng.choice("abcdeéßñ the 123ABC\n \U0001f600") for _ in range(rng.choice([1, 3, 8, 20, 47, 48, 49, 60, 300]))) for _ in range(2000)]
    for w in [*words, "a" * 3000, "ab" * 5000]:
        assert bpe.merged(w.encode(), ranks) == encoder._encode_single_piece(w.encode())


def test_phrases_against_a_plain_parse(spark):
    """Phrases as the definition says, byte by byte; the likeness of small sets is their resemblance."""

    def plain(data):
        known, out, at = set(), [], 0
        while at < len(data):
            end = at + 1
            while end < len(data) and data[at:end] in known:
                end += 1
            known.add(data[at:end])
            out.append(data[at:end])
            at = end
        return out

    texts = [t or "" for _, t, _ in corpus()]
    for t in texts:
        data = t.encode()
        ends = phrases.parse(data, 0, set())
        assert [data[a:b] for a, b in zip([0, *ends[:-1]], ends)] == plain(data)
    short = [t[:40] for t in texts if len(t) > 40]
    for a, b in zip(short, short[1:]):
        x, y = set(plain(a.encode())), set(plain(b.encode()))
        assert phrases.likeness(phrases._of(a)[2], phrases._of(b)[2]) == pytest.approx(len(x & y) / len(x | y))


def test_ids_that_are_null_or_wide_spread_over_tasks(spark):
    rng = random.Random(4)
    rows = [(None, f"text {i} " * 3, "a") for i in range(300)] + [(rng.randrange(-(1 << 63) + 1, 1 << 63), f"wide {i}", "a") for i in range(300)]
    df = phrases.compare_with_edits(docs(spark, rows))
    got = df.selectExpr("doc_id", "n_chars", "spark_partition_id() as p").collect()
    assert len(got) == 600 and len({r["p"] for r in got if r["doc_id"] is None}) > 1 and len({r["p"] for r in got if r["doc_id"] is not None}) > 1


def test_gradients_of_the_attention_model():
    rng = np.random.default_rng(2)
    d, k = 5, 3
    p = {"W": rng.normal(size=(d, k)), "b": rng.normal(size=k), "V": rng.normal(size=(k, k)), "U": rng.normal(size=(k, k)), "w": rng.normal(size=k), "c": rng.normal(size=k), "d": np.array(0.3)}
    x, per, y, weight = rng.normal(size=(9, d)), np.array([2, 1, 4, 2]), np.array([0.0, 1, 1, 0]), np.array([1.0, 2, 2, 1])

    def loss():
        logit = quality._forward(p, x, per)[0]
        return (weight * (np.logaddexp(0, logit) - y * logit)).mean()

    g = quality._gradients(p, x, per, y, weight)
    for name in p:
        flat = p[name].reshape(-1)
        for i in range(flat.size):
            old, step = flat[i], 1e-6
            flat[i] = old + step
            up = loss()
            flat[i] = old - step
            down = loss()
            flat[i] = old
            assert np.asarray(g[name]).reshape(-1)[i] == pytest.approx((up - down) / (2 * step), abs=1e-6)


def test_lexicon_against_plain_search():
    """The automaton's sum is that of all entries wherever they stand, less those inside exceptions."""
    rng = random.Random(6)
    lexicon = toxicity.Lexicon({" scum ": 4.0, " trash ": 3.0, " blor": 2.5, " idiot ": 4.0})
    parts = ["pond scum", "scum", "trash can", "trash", "blorgface", "1d10t", "river", "іdіоt", "s\u200bcum", "id iot"]
    for _ in range(200):
        folded = toxicity.fold(" , ".join(rng.choice(parts) for _ in range(rng.randrange(1, 9))))
        total = sum(w * sum(folded.startswith(e, i) for i in range(len(folded))) for e, w in lexicon.entries.items())
        for phrase in lexicon.exceptions:
            whole = toxicity.fold(phrase)
            total -= sum(folded.startswith(whole, i) for i in range(len(folded))) * sum(w for e, w in lexicon.entries.items() if e in whole)
        assert sum(w for _, w in lexicon.automaton().iter(folded)) == pytest.approx(total)


def test_draws_follow_the_hypergeometric_law():
    from math import comb

    seen = {}
    for seed in range(4000):
        m = shards.communication_matrix([4, 6], 2, seed)
        seen[int(m[0, 0])] = seen.get(int(m[0, 0]), 0) + 1
    for k in range(5):
        p = comb(5, k) * comb(5, 4 - k) / comb(10, 4)
        assert abs(seen.get(k, 0) / 4000 - p) < 5 * (p * (1 - p) / 4000) ** 0.5 + 1e-9


def test_unknown_words_are_one_token(spark, tmp_path):
    """Held-out rows with words that no training row has score above the base, and their tokens add up as said."""
    from math import log2

    rng = random.Random(11)
    word = lambda: "".join(rng.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(9))
    common = [word() for _ in range(40)]
    held = lambda i: zlib.crc32(str(i).encode()) % 7 == 2
    rows = [(i, " ".join(word() if rng.random() < 0.3 else rng.choice(common) for _ in range(30))) for i in range(120)] + [(200, None), (201, "")]
    spark.createDataFrame(rows, "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    got = {r["doc_id"]: r for r in op_queries.op6_context_tree_weighting(spark, str(tmp_path)).collect()}
    some = [r for r in got.values() if r["held_out"]]
    assert len(got) == len(rows) and len(some) > 5 and all(np.isfinite(r["score"]) for r in got.values())
    assert sum(r["score"] for r in some) > sum(r["base_score"] for r in some) > sum(r["spelled_score"] for r in some)
    train = Counter(w for i, t in rows if not held(i) for w in (t or "").split())
    novelty = (sum(n == 1 for n in train.values()) + 0.5) / (sum(train.values()) + 1)
    docs_ = spark.read.parquet(str(tmp_path / "documents.parquet"))
    model = context_tree.train(docs_.where("crc32(cast(cast(doc_id as string) as binary)) % 7 <> 2"))
    i, text = next((i, t) for i, t in rows if held(i) and t)
    stream, at, _ = context_tree.coded(np.frombuffer(text.encode(), np.uint8), np.array([0, len(text)]))
    bits, place, want = model.code_lengths(context_tree.grams(stream, at)), 0, 0.0
    for w in text.split():
        known = train[w] > 0
        want += (bits[place : place + len(w)].sum() - log2(1 - novelty) if known else -log2(novelty)) + bits[place + len(w)]
        place += len(w) + 1
    assert got[i]["score"] == pytest.approx(-want / log2(10), rel=1e-4) and got[i]["spelled_score"] == pytest.approx(-bits.sum() / log2(10), rel=1e-4)


def test_coded_bytes_and_looked_up_values():
    rng = random.Random(3)
    docs_ = ["".join(rng.choice("aB \u00e9\t\nxyz  ") for _ in range(rng.choice([0, 0, 1, 2, 5, 9, 30]))).encode() for _ in range(200)]
    stream, at, counts = context_tree.coded(np.frombuffer(b"".join(docs_), np.uint8), np.concatenate(([0], np.cumsum([len(x) for x in docs_]))))
    want = [b" ".join(x.lower().split()) + b"\n" for x in docs_]
    assert [stream[a:b].tobytes() for a, b in zip(at[:-1], at[1:])] == want and counts.tolist() == [len(x.split()) for x in docs_]
    padded = [(b"\n" * context_tree.DEPTH) + x for x in want]
    assert context_tree.grams(stream, at).tolist() == [int.from_bytes(x[i : i + context_tree.DEPTH + 1], "big") for x in padded for i in range(len(x) - context_tree.DEPTH)]
    keys = np.unique(np.random.default_rng(1).integers(0, 1 << 56, 50_000, dtype=np.uint64))
    spot = np.random.default_rng(2).integers(0, len(keys), 200_000)
    assert (context_tree._lookup(keys, np.arange(len(keys), dtype=np.float32))(keys[spot]) == spot).all()
    raw, end = bpe.varints(np.array([0, 127, 128, 1 << 40]))
    assert end.tolist() == [1, 2, 4, 10] and bpe.unvarint(raw).tolist() == [0, 127, 128, 1 << 40]


def test_bpe_ids_leave_a_stretch_at_a_time():
    """The ids of a chunk are never copied into one column, whose batch the JVM and the worker would hold whole."""
    words, stretches = 300, 40
    ids = [list(range(k, k + 1 + k % 5)) for k in range(words)]
    size, codes = bpe._pack(np.diff(np.arange(words), prepend=0), np.array([len(x) for x in ids]), np.concatenate(ids))
    digest = hashlib.blake2b(b"x", digest_size=16).digest()
    back = pa.table({"chunk": [0], "size": pa.array([size], pa.int32()), "codes": pa.array([codes], pa.binary()), "digest": pa.array([digest], pa.binary())})
    rng, rows, want = np.random.default_rng(1), [], {}
    for k in range(stretches):
        seq = rng.integers(0, words, 30_000)
        counts, names = [0, 10_000, 0, 20_000], [None if k == 3 else 4 * k, 4 * k + 1, 4 * k + 2, 4 * k + 3]
        for name, some in zip(names, np.split(seq, np.cumsum(counts)[:-1])):
            want[name] = np.concatenate([np.zeros(0, int), *(ids[w] for w in some.tolist())]).astype("<u4").tobytes()
        packed = bpe.varint(seq).tobytes()
        rows.append({"chunk": 0, "doc_ids": names, "counts": counts, "size": len(packed), "numbers": pa.compress(packed, "zstd", asbytes=True), "digest": digest, "stretch": k})
    kinds = pa.schema([("chunk", pa.int64()), ("doc_ids", pa.list_(pa.int64())), ("counts", pa.list_(pa.int32())), ("size", pa.int32()), ("numbers", pa.binary()), ("digest", pa.binary()), ("stretch", pa.int64())])
    out = bpe._assemble(pa.Table.from_pylist(rows[::-1], kinds), back)
    assert {r["doc_id"]: r["ids"] for r in out.to_pylist()} == want
    assert all(4 * r["n_tokens"] == len(r["ids"]) for r in out.to_pylist())
    assert max(b.nbytes for b in out.to_batches()) < 2 * sum(map(len, want.values())) / stretches

"""Each operator against brute force on small tables with odd rows."""

import hashlib
import re
import time
import zlib
from collections import defaultdict

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from distagg.llm import langid, lines, mixing, packing, pii, queries, search, shingles, suffixes, textvec, toxicity, vectors
from distagg.llm.components import components
from distagg.sources import scratch
from distagg.sources.tables import table

WORD = re.compile(r"[^\x20\x09-\x0D]+")
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, size long, mix string, `CUTS` int"


def docs_of(spark, texts, **cols):
    rows = [(i, t, cols.get("lang", [None] * 99)[i % 99] if "lang" in cols else "en", ["a", "b", None][i % 3], len(t or ""), 1, "x", 2) for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, SCHEMA)


ODD = [None, "", " ", "\n\n", "one", "Ünï çödé 日本 語", "a" * 5000, "w " * 3000, "same text here now", "same text here now", "tail\x1cx <|endoftext|> y"]


@pytest.fixture(scope="module")
def corpus(spark, sf):
    return table(spark, sf, "documents").toPandas()


def none_of(spark):
    return docs_of(spark, ["x"]).where("false")


@pytest.mark.parametrize("name", sorted(queries.oracle_sql()))
def test_query_equals_sql(name, same):
    same(queries.queries()[name], queries.oracle_sql()[name])


# ---------------------------------------------------------------- words and hashes


def test_words_and_hashes_follow_the_text():
    texts = ["a b", None, "", "b  a\tc\n", "A b"]
    data, offsets = textvec.flat(pa.array(texts))
    low = textvec.lower_ascii(data)
    starts, stops, first = textvec.word_spans(low, offsets)
    h = textvec.Ranges(low).hash(starts, stops)
    assert [b - a for a, b in zip(first, first[1:])] == [2, 0, 0, 3, 2]
    assert h[0] == h[3] == h[5] and h[1] == h[2] == h[6] and h[4] not in (h[0], h[1])
    assert [list(x) for x in shingles.shingle_sets(pa.array(["p q r"]), 2)][0] == sorted([list(x) for x in shingles.shingle_sets(pa.array(["p q", "q r"]), 2)][0] + [list(x) for x in shingles.shingle_sets(pa.array(["p q", "q r"]), 2)][1])


def test_long_texts_are_hashed_in_blocks(monkeypatch):
    rng = np.random.default_rng(9)
    texts = ["".join(rng.choice(list("aB c\n1é"), 400)) for _ in range(5)] + ["x" * 900, "", " ", "tail"]
    whole = {}
    for size in (1 << 20, 16):
        monkeypatch.setattr(textvec, "SLICE", size)
        monkeypatch.setattr(textvec, "_powers", [])
        words = [w.tolist() for _, w in suffixes.word_hashes(pa.array(texts))]
        sets = [x.tolist() for x in shingles.shingle_sets(pa.array(texts), 3)]
        tox = sorted((int(t), int(h)) for text, hs in toxicity.features(pa.array(texts)) for t, h in zip(text, hs))
        grams = np.concatenate([c for _, c in langid.gram_counts(pa.array(texts))]).tolist()
        cuts = sorted(tuple(map(int, x)) for c in lines.line_chunks(pa.array(texts)) for x in zip(*c))
        whole.setdefault("v", (words, sets, tox, grams, cuts))
        assert whole["v"] == (words, sets, tox, grams, cuts)


# ---------------------------------------------------------------- 1 line dedup


def test_shared_chunks_go_once_and_keep_the_first(spark):
    passage = "\n".join(f"shared line number {i} with some words" for i in range(30))
    texts = [f"intro {d}\nalpha {d}\n{passage}\nbeta {d}\nend {d}" for d in range(4)] + [None, "", "only one line", "own first\nown second\nown third"]
    rows, removed = lines.dedup_lines(docs_of(spark, texts))
    got = {r["doc_id"]: r for r in rows.collect()}
    assert got[0]["text"] == texts[0] and got[0][removed] == 0
    for d in (1, 2, 3):
        left = got[d]["text"].split("\n")
        assert f"alpha {d}" in left and f"end {d}" in left and len(left) <= 12
        assert got[d][removed] == len(texts[d].split("\n")) - len(left) >= 22
    for d in (4, 5, 6, 7):
        assert got[d]["text"] == texts[d] and got[d][removed] == 0


def test_boundaries_resist_shifts():
    base = [f"line {i * i} of a text" for i in range(60)]
    chunk = lambda ls: {tuple(ls[f : f + n]) for _, f, n, *_ in zip(*next(lines.line_chunks(pa.array(["\n".join(ls)]))))}
    a, b = chunk(base), chunk(["new line"] + base)
    assert len(a - b) <= 1 and all(len(c) >= 2 for c in a)


def test_equal_hash_with_other_bytes_stays(spark, monkeypatch):
    rows, removed = lines.dedup_lines(docs_of(spark, ["aaaa aaaa aaaa\nbbbb bbbb bbbb", "aaaa aaaa aaaa\nbbbb bbbb bbbc"]))
    assert {r[removed] for r in rows.collect()} == {0}


def lines_left(texts, least=lines.LEAST):
    """Brute force: lines in a run of two lines and ``least`` bytes that stood before go."""
    split = [t.split("\n") for t in texts]
    before, left = set(), []
    for d, ls in enumerate(split):
        runs = [(a, b, "\n".join(ls[a:b])) for a in range(len(ls)) for b in range(a + 2, len(ls) + 1)]
        runs = [r for r in runs if len(r[2].encode()) >= least]
        gone = set()
        for a, b, body in runs:
            if body in before or any(y <= a and body == z for _, y, z in runs):
                gone |= set(range(a, b))
        before |= {body for *_, body in runs}
        left.append("\n".join(x for i, x in enumerate(ls) if i not in gone))
    return left


def test_short_passages_between_other_lines_go(spark):
    texts = []
    for n in range(2, 9):
        shared = [f"passage of {n} lines, its line {i} in full" for i in range(n)]
        texts += ["\n".join([f"{w} before {n}", f"{w} just before {n}", *shared, f"{w} just after {n}", f"{w} after {n}"]) for w in ("first", "second", "third")]
    rows, removed = lines.dedup_lines(docs_of(spark, texts))
    got = [(r["text"], r[removed]) for r in rows.orderBy("doc_id").collect()]
    assert [t for t, _ in got] == lines_left(texts)
    assert [k for _, k in got] == [k for n in range(2, 9) for k in (0, n, n)]


def test_lines_equal_brute_force(spark):
    rng = np.random.default_rng(5)
    stock = ["", "a", "bb", "ccc", "short one", "ünï", *(f"a line of some length {i}" for i in range(6))]
    texts = ["\n".join(stock[i] for i in rng.integers(0, len(stock), rng.integers(1, 14))) for _ in range(90)]
    texts += ["a line of some length\n" * 5, texts[3], texts[3] + "\n" + texts[3]]
    rows, _ = lines.dedup_lines(docs_of(spark, texts))
    assert [r["text"] for r in rows.orderBy("doc_id").collect()] == lines_left(texts)


def test_lines_of_a_crowd_and_without_broadcasts(spark, monkeypatch):
    monkeypatch.setattr(scratch, "BROADCAST_BYTES", 0)
    rng = np.random.default_rng(8)
    passage = "a passage of two lines that\nvery many documents share"
    texts = [f"own line {i} {rng.integers(1000)}\n{passage}\nanother own line {i}" for i in range(700)]
    rows, removed = lines.dedup_lines(docs_of(spark, texts))
    assert [r["text"] for r in rows.orderBy("doc_id").collect()] == lines_left(texts)


def test_lines_of_the_corpus_equal_brute_force(spark, corpus):
    rows, _ = lines.dedup_lines(table(spark, "/root/testdata/sf0.001", "documents"))
    ordered = corpus.sort_values("doc_id")
    assert [r["text"] for r in rows.orderBy("doc_id").collect()] == lines_left([t or "" for t in ordered.text])


def test_lines_odd_rows(spark):
    rows, removed = lines.dedup_lines(docs_of(spark, ODD))
    assert rows.count() == len(ODD) and lines.dedup_lines(none_of(spark))[0].count() == 0
    assert {r["CUTS"] for r in rows.collect()} == {2}


# ---------------------------------------------------------------- 2 vectors, 8 search


def embedding_rows(spark):
    rng = np.random.default_rng(1)
    base = rng.normal(size=(40, 16))
    rows, n = [], 0
    for i in range(300):
        v = base[i % 40] + rng.normal(size=16) * 0.03 * (i % 5)
        rows.append((i, [float(x) for x in v], i % 3 if i % 7 else None))
    n = len(rows)
    nan, inf = float("nan"), float("inf")
    rows += [(n, None, 1), (n + 1, [0.0] * 16, 1), (n + 2, [nan] * 16, 1), (n + 3, [inf] * 16, 1), (n + 4, rows[1][1], 1), (n + 5, rows[1][1], 1), (n + 6, [1.0, 2.0], 1), (n + 7, [None] * 16, 1), (n + 8, [], 1)]
    return spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int"), rows


def usable(v):
    return bool(v) and all(x is not None and np.isfinite(x) for x in v)


def test_vectors_equal_brute_force(spark):
    df, rows = embedding_rows(spark)
    good = [(i, np.array(v), l) for i, v, l in rows if usable(v) and any(v) and l is not None]
    links, parent = defaultdict(int), {i: i for i, _, _ in rows}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, (i, v, l) in enumerate(good):
        for j, w, m in good[a + 1 :]:
            if l == m and len(v) == len(w) and v @ w / np.sqrt((v @ v) * (w @ w)) >= 0.98:
                links[i] += 1
                links[j] += 1
                x, y = find(i), find(j)
                parent[max(x, y)] = min(x, y)
    got = {r["vec_id"]: (r["n_links"], r["component_id"], r["kept"]) for r in vectors.near_duplicates(df).collect()}
    assert got == {i: (links[i], find(i), find(i) == i) for i, _, _ in rows}
    assert vectors.near_duplicates(df.where("false")).count() == 0


def test_crowded_buckets_are_split_without_loss(spark, monkeypatch):
    monkeypatch.setattr(vectors, "BLOCK", 8)
    rng = np.random.default_rng(2)
    one = rng.normal(size=8)
    df = spark.createDataFrame([(i, [float(x) for x in one + rng.normal(size=8) * 1e-4], 0) for i in range(60)], "vec_id long, embedding array<double>, label int")
    got = vectors.near_duplicates(df).collect()
    assert {(r["n_links"], r["component_id"]) for r in got} == {(59, 0)}


def test_search_odd_rows_ties_and_blocks(spark, monkeypatch):
    df, rows = embedding_rows(spark)
    good = [(i, [int(np.floor(256 * x)) for x in v]) for i, v, _ in rows if v is not None and usable(v or [0.0])]
    monkeypatch.setattr(search, "BLOCK", 2)
    got = defaultdict(list)
    for r in search.top_k(df, df.where("vec_id % 50 = 0")).orderBy("query_id", "rank").collect():
        got[r["query_id"]].append((r["vec_id"], r["score"]))
    for q, w in good:
        if q % 50 == 0:
            s = sorted((-sum(a * b for a, b in zip(w, v)), i) for i, v in good if i != q)[:5]
            assert got[q] == [(i, -x) for x, i in s]
    assert search.top_k(df.where("false"), df.where("false")).count() == 0


def test_search_of_repeated_ids(spark):
    rows = [(0, [1.0, 0.0]), (0, [0.0, 1.0]), (1, [2.0, 0.0]), (1, [2.0, 0.0]), (2, [0.0, 3.0]), (None, [9.0, 9.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = [(r["rank"], r["vec_id"], r["score"]) for r in search.top_k(df, df.where("vec_id = 0"), 3).orderBy("rank").collect()]
    assert got == [(1, 2, 3 * 65536), (2, 1, 2 * 65536), (3, 1, 2 * 65536)]


# ---------------------------------------------------------------- 3 personal data


def plain_spans(text):
    kinds = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}
    out = []
    for n, (kind, p) in enumerate(kinds.items()):
        for m in re.finditer(p, text):
            d = re.sub("[^0-9]", "", m.group())
            ok = {"email": True, "ip": kind == "ip" and all(int(x) <= 255 for x in m.group().split(".")), "card": 14 <= len(d) <= 19 and pii.luhn(d), "phone": 10 <= len(d) <= 15}[kind]
            if ok:
                out.append((m.start(), n, m.end()))
    return sorted(out)


def test_base_spans_equal_the_patterns():
    rng = np.random.default_rng(3)
    texts = ["a@b.c@d.e x@y @z.a a@@b.c", "1.2.3.4.5.6.7.8 1..2.3.4.5 256.1.1.1 001.2.3.4", "+1 (736) 555-2678. +12345678901-", "4111 1111 1111 1111, 4111-1111-1111-1112"]
    texts += ["".join(rng.choice(list("ab1.@+-4 ()"), 60)) for _ in range(400)]
    for t in texts:
        assert pii.base_spans(t) == plain_spans(t), t


def test_base_columns_of_all_documents_equal_the_patterns(spark):
    docs = table(spark, "/root/testdata/sf0.01", "documents")
    texts = {r[0]: r[1] or "" for r in docs.select("doc_id", "text").collect()}
    for r in pii.find(docs).collect():
        base = plain_spans(texts[r["doc_id"]])
        told = ",".join(f"{pii.KINDS[k]}:{a}:{b}" for a, k, b in base)
        assert r["base_sha256"] == hashlib.sha256(told.encode()).hexdigest()
        assert [r[f"n_{k}"] for k in pii.KINDS[:4]] == [sum(k == j for _, j, _ in base) for k in range(4)]
        spans = set(filter(None, r["spans"].split(",")))
        assert spans >= set(filter(None, told.split(","))) and len(spans) == r["n_spans"] == len(base) + r["n_added"]


def test_field_adds_what_patterns_miss_and_nothing_else():
    field = pii.fit()
    cases = [
        ("please call (555) 010-2233 at noon", [("phone", "(555) 010-2233")]),
        ("call 555 010 2233 now", [("phone", "555 010 2233")]),
        ("my phone is 020 7946 0958", [("phone", "020 7946 0958")]),
        ("des +1 (826) 555-4081 190.137.223.20 du", [("phone", "+1 (826) 555-4081")]),
        ("la 4111111111111111 5500000000000004 la", [("card", "4111111111111111"), ("card", "5500000000000004")]),
        ("jane [at] example.com", [("email", "jane [at] example.com")]),
        ("ask jane (at) example (dot) org today", [("email", "jane (at) example (dot) org")]),
        ("ssn 123-45-6789", [("id", "123-45-6789")]),
        ('so token = "04dbebab91ab85687d33eeaaf9ac699e1188f962" it', [("secret", "04dbebab91ab85687d33eeaaf9ac699e1188f962")]),
        ("api_key=" + "a1" * 40, [("secret", "a1" * 40)]),
        ("plain words and 12 numbers in 1999", []), ("see 3.2.1 and 4.0", []), ("card 4111 1111 1111 1111 here", []),
        ("commit 04dbebab91ab85687d33eeaaf9ac699e1188f962 merged", []), ("sum of 100 200 300 and 400", []), ("on 2004-05-17 at 10:30", []),
    ]
    texts = [t for t, _ in cases]
    added = pii.added_spans(field, texts, [pii.base_spans(t) for t in texts])
    assert [[(pii.KINDS[k], t[a:b]) for a, k, b in sorted(m)] for t, m in zip(texts, added)] == [want for _, want in cases]


def test_field_is_right_on_sentences_of_other_wording():
    held = ("you can dial {phone} any day", "ask for Ann, {phone}", "our line {phone} is open", "text {phone} or not", "reply to {email} today", "jot to {spelt}", "the node {ip} went away", "charge {card} twice", 'set token="{secret}" now', "my api key {secret} leaked", "her password: {pass} as before", "the ssn {ssn} of Joe", "transfer to iban {iban} soon")
    clean = ("born in {year} and {year}", "release {version} of {date}", "about {amount} people", "{few} of {few} won", "read {pages} by {time}", "isbn {isbn} sold out", "in order {order} we trust", "flat {room} is free", "merged commit {sha} again", "{w} {few} {w}, {w} {year}. {w}")
    field = pii.fit()
    rows = pii.labelled(77, 12, held) + pii.labelled(78, 12, clean)
    base = [pii.base_spans(t) for t, _ in rows]
    right = found = there = 0
    for (_, marked), b, m in zip(rows, base, pii.added_spans(field, [t for t, _ in rows], base)):
        want = {(x, k - 1, y) for x, y, k in marked}
        got = set(b) | set(m)
        right, found, there = right + len(got & want), found + len(got), there + len(want)
    assert right / found >= 0.93 and right / there >= 0.9, (right, found, there)


def test_words_of_any_length_are_read_whole():
    long = "1" * 300_000 + "x" * 300_000
    assert pii.shape(long) == "9[20]a" and pii.shape("a1" * 50_000).startswith("a9a9a9~99~")
    text = "x" + "(" * 200_000 + "1"
    assert pii.added_spans(pii.fit(), [text], [pii.base_spans(text)]) == [[]]
    assert pii.core("x" * 50 + "=" + "(" * 100_000 + "12)")[1] == 100_054


def test_viterbi_is_the_best_of_all_paths():
    from itertools import product

    rng = np.random.default_rng(4)
    k = len(pii.STATES)
    f = pii.Field({}, np.zeros((0, k)), rng.normal(size=(k, k)), rng.normal(size=k))
    runs = [rng.normal(size=(n, k)) for n in (1, 3, 4)]
    for r, path in zip(runs, pii.viterbi(f, runs)):
        score = lambda p: f.start[p[0]] + sum(r[i][s] for i, s in enumerate(p)) + sum(f.step[a, b] for a, b in zip(p, p[1:]))
        assert tuple(path) == max(product(range(k), repeat=len(r)), key=score)


def test_pii_rows_and_redaction(spark):
    text = "write jo@example.com or +1 555 010 2233"
    rows = {r["doc_id"]: r for r in pii.find(docs_of(spark, [text, *ODD])).collect()}
    assert rows[0]["n_email"] == 1 and rows[0]["n_phone"] == 1
    assert rows[1]["base_sha256"] == hashlib.sha256(b"").hexdigest() and rows[1]["spans"] == ""
    assert pii.redact(text, rows[0]["spans"]) == "write [email] or [phone]"
    assert pii.find(none_of(spark)).count() == 0


# ---------------------------------------------------------------- 4 packing


def test_packing_is_whole_gapless_and_tight(spark, corpus):
    from distagg import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("word_bpe_49k.json")
    model = Tokenizer.from_file(path)
    texts = ODD + corpus["text"].tolist()[:60]
    got = packing.pack(docs_of(spark, texts), path).toPandas()
    for i, t in enumerate(texts):
        ids = np.array([*model.encode(t or "", add_special_tokens=False).ids, 0], "<u4")
        mine = got[got.doc_id == i].sort_values("piece")
        assert mine.start.tolist() == list(range(0, len(ids), 2048)) and mine.length.sum() == len(ids)
        assert mine.ids_crc32.tolist() == [zlib.crc32(ids[s : s + 2048].tobytes()) for s in mine.start]
    got = got.sort_values(["sequence_id", "offset"])
    assert (got.groupby("sequence_id").length.cumsum() - got.length == got.offset).all()
    total = got.groupby("sequence_id").length.sum()
    assert total.max() <= 2048 and len(total) <= -(-got.length.sum() // 2048) + 1
    assert packing.pack(none_of(spark), path).count() == 0


def test_packing_of_null_and_repeated_ids(spark):
    from distagg import _tokenizer_assets

    rows = [(None, "a b"), (None, None), (5, "c"), (5, "c"), (6, "word " * 3000)]
    got = packing.pack(spark.createDataFrame(rows, "doc_id long, text string"), _tokenizer_assets.path("word_bpe_49k.json")).toPandas()
    assert sorted(got.doc_id.fillna(-1).astype(int).tolist()) == [-1, -1, 5, 5, 6, 6]
    got = got.sort_values(["sequence_id", "offset"])
    assert (got.groupby("sequence_id").length.cumsum() - got.length == got.offset).all()


def test_groups_of_bins_merge_as_a_tree(spark, monkeypatch):
    from distagg import _tokenizer_assets

    monkeypatch.setattr(packing, "LEAF", 4)
    monkeypatch.setattr(packing, "FAN_IN", 2)
    texts = ["word " * (50 + 37 * i % 400) for i in range(120)]
    df = docs_of(spark, texts).repartition(8)
    got = packing.pack(df, _tokenizer_assets.path("word_bpe_49k.json"), chunk=5).toPandas().sort_values(["sequence_id", "offset"])
    assert len(got) == 120 and (got.groupby("sequence_id").length.cumsum() - got.length == got.offset).all()
    assert got.groupby("sequence_id").length.sum().max() <= 2048
    assert got.sequence_id.nunique() <= 1.35 * got.length.sum() / 2048 + 1


# ---------------------------------------------------------------- 5 passages


def covered(got):
    return {(r["doc_id"], p) for r in got for p in range(r["start_word"], r["start_word"] + r["n_words"])}


def brute_passages(texts, least, within=False):
    words = [WORD.findall(t or "") for t in texts]
    seen = defaultdict(set)
    for i, w in enumerate(words):
        for p in range(len(w) - least + 1):
            seen[tuple(w[p : p + least])].add((i, p) if within else i)
    return {(i, q) for i, w in enumerate(words) for p in range(len(w) - least + 1) if len(seen[tuple(w[p : p + least])]) > 1 for q in range(p, p + least)}


@pytest.mark.parametrize("crowd,few", [(200_000, 2_000_000), (2, 2_000_000), (2, 0), (200_000, 0)])
def test_passages_equal_brute_force(spark, monkeypatch, crowd, few):
    monkeypatch.setattr(suffixes, "CROWD", crowd)
    monkeypatch.setattr(suffixes, "FEW", few)
    rng = np.random.default_rng(5)
    own = lambda n: " ".join(f"w{x}" for x in rng.integers(0, 30, n))
    shared = [own(n) for n in (55, 50, 49, 70)]
    texts = [f"{own(20)} {shared[i % 4]} {own(9)} {shared[(i // 4) % 4]}" for i in range(24)] + [shared[0], shared[2], None, "", "x y", "z " * 300, "z " * 200]
    got = suffixes.repeated_passages(docs_of(spark, texts)).collect()
    assert covered(got) == brute_passages(texts, 50)
    assert covered(suffixes.repeated_passages(docs_of(spark, texts), within=True).collect()) == brute_passages(texts, 50, True)
    assert suffixes.repeated_passages(none_of(spark)).count() == 0


def test_passages_of_colliding_hashes_are_compared_as_words(spark):
    rng = np.random.default_rng(6)
    own = lambda n: " ".join(f"w{x}" for x in rng.integers(0, 9, n))
    shared = [own(60), own(52)]
    texts = [f"{own(8)} {shared[i % 2]} {own(5)}" for i in range(7)] + [own(120) for _ in range(4)]
    for bits in (1, 33, 34):
        got = suffixes.repeated_passages(docs_of(spark, texts), bits=bits).collect()
        assert covered(got) == brute_passages(texts, 50), bits


def test_passages_of_a_crowd_and_of_repeated_rows(spark, monkeypatch):
    monkeypatch.setattr(suffixes, "CROWD", 50)
    rng = np.random.default_rng(7)
    words = lambda n: " ".join(f"w{x}" for x in rng.integers(0, 500, n))
    passage = words(70)
    texts = [f"{words(30)} {passage}  {words(20)}" for _ in range(700)]
    df = docs_of(spark, texts)
    got = suffixes.repeated_passages(df.union(df.limit(20))).collect()
    assert covered(got) == brute_passages(texts, 50) and len(covered(got)) >= 700 * 70
    assert suffixes.repeated_passages(docs_of(spark, texts[:1]).union(docs_of(spark, texts[:1]))).count() == 0


def test_passages_of_all_documents_equal_brute_force(spark):
    docs = table(spark, "/root/testdata/sf0.01", "documents").orderBy("doc_id")
    ids, texts = zip(*((r[0], r[1]) for r in docs.select("doc_id", "text").collect()))
    assert covered(suffixes.repeated_passages(docs).collect()) == {(ids[i], p) for i, p in brute_passages(texts, 50)}


# ---------------------------------------------------------------- 6 mixing


def test_targets_stop_at_three_times_and_are_met(spark, corpus):
    texts = ["a b c"] * 3 + [None, ""] + corpus["text"].tolist()[:80]
    got = mixing.mix(docs_of(spark, texts)).toPandas()
    assert got["size"].tolist().count(0) >= 2 and (got.taken <= 3 * got["size"]).all()
    sums = got.assign(source=[["a", "b", None][i % 3] or "" for i in got.doc_id]).groupby("source")
    for _, s in sums:
        assert s.taken.sum() == int(np.floor(s.target.iloc[0]))
        assert s.target.iloc[0] <= 3 * s.source_size.iloc[0] + 1e-6
    assert abs(sums.target.first().sum() - got["size"].sum()) < 1e-3
    again = mixing.mix(docs_of(spark, texts).repartition(5)).toPandas()
    assert got.sort_values("doc_id").taken.tolist() == again.sort_values("doc_id").taken.tolist()
    whole = mixing.mixed_documents(docs_of(spark, texts))
    assert whole.columns == docs_of(spark, ["x"]).columns and whole.count() > 0
    assert mixing.mix(none_of(spark)).count() == 0


def test_mixing_repeated_rows(spark):
    df = docs_of(spark, ["a b c d", "e f g h i"])
    got = mixing.mix(df.union(df)).toPandas()
    assert len(got) == 4 and (got.taken <= 3 * got["size"]).all()


def test_mixing_stays_in_the_jvm(spark, sf):
    plan = mixing.mix(table(spark, sf, "documents"))._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Arrow|Pandas", plan)


# ---------------------------------------------------------------- 7 language, 9 toxicity


def test_language_is_found_on_held_out_rows(spark):
    docs = table(spark, "/root/testdata/sf0.01", "documents")
    got = langid.identify(docs, langid.train(docs)).join(docs.select("doc_id", "lang"), "doc_id").toPandas()
    held = got[got.held_out]
    assert (held.lang_pred == held.lang).mean() > 0.97 and got.score.between(0, 1).all()
    assert set(held.doc_id) == {i for i in got.doc_id if zlib.crc32(str(i).encode()) % 5 == 0}
    rows = {r["doc_id"]: r for r in langid.identify(docs_of(spark, [*ODD, "123 456"]), langid.train(docs)).collect()}
    assert [rows[i]["lang_pred"] for i in (0, 1, 2, 3, len(ODD))] == ["und"] * 5
    assert langid.train(none_of(spark)) is None and langid.identify(docs_of(spark, ["abc"]), None).first()["lang_pred"] == "und"


def test_toxicity_on_held_out_rows_and_mentions(spark):
    docs, labels = (table(spark, "/root/testdata/sf0.1", t) for t in ("documents", "labels"))
    model = toxicity.train(docs, labels)
    got = toxicity.score(docs, model).join(labels, "doc_id").toPandas()
    held = got[got.held_out]
    hit = ((held.predicted == 1) & (held.toxic == 1)).sum()
    assert hit / (held.predicted == 1).sum() > 0.9 and hit / (held.toxic == 1).sum() > 0.7
    base = "the people of the town met in the old hall"
    texts = [base] + [f"{base} {t}" for kind in toxicity.IDENTITY for t in kind]
    scores = [r["score"] for r in toxicity.score(docs_of(spark, texts), model).orderBy("doc_id").collect()]
    assert max(scores) - min(scores) < 0.05
    assert toxicity.without_toxic(docs_of(spark, ODD), model).count() == len(ODD)


def test_regularisation_narrows_counterfactual_gaps():
    rng = np.random.default_rng(6)
    x = (rng.random((400, 6)) < 0.3).astype(float)
    y = (x[:, 0] + x[:, 1] > 0).astype(float)
    other = x.copy()
    other[:, 1] = 1 - other[:, 1]
    gap = lambda f: abs(toxicity.fit(x, y, np.ones(400), other, fairness=f)[0][1])
    assert gap(50.0) < 0.5 * gap(0.0)


def test_toxicity_without_labels(spark):
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    assert toxicity.train(docs_of(spark, ODD), none) is None
    assert {r["score"] for r in toxicity.score(docs_of(spark, ODD), None).collect()} == {0.0}
    assert toxicity.score(none_of(spark), None).count() == 0


# ---------------------------------------------------------------- 10 Jaccard


def brute_jaccard(ids, texts, n, percent):
    up = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    sets = []
    for t in texts:
        w = WORD.findall((t or "").translate(up))
        sets.append({tuple(w[i : i + n]) for i in range(max(1, len(w) - n + 1))} if w else set())
    parent = list(range(len(ids)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i, s in enumerate(sets):
        for j in range(i):
            common = len(s & sets[j])
            if s and sets[j] and 100 * common >= percent * (len(s) + len(sets[j]) - common):
                a, b = find(i), find(j)
                parent[max(a, b)] = min(a, b)
    low = defaultdict(lambda: 1 << 62)
    for i in range(len(ids)):
        low[find(i)] = min(low[find(i)], ids[i])
    return {ids[i]: (len(sets[i]), low[find(i)]) for i in range(len(ids))}


@pytest.mark.parametrize("block,share", [(1024, 2000), (4, 5)])
@pytest.mark.parametrize("n,percent", [(4, 85), (5, 80)])
def test_jaccard_equals_brute_force(spark, monkeypatch, n, percent, block, share):
    monkeypatch.setattr(shingles, "BLOCK", block)
    monkeypatch.setattr(shingles, "FREQUENT_SHARE", share)
    rng = np.random.default_rng(7)
    texts = list(ODD) + ["A b c", "a B c", "a b c d e f g h", "a b c d e f g h i"]
    for length in (8, 14, 40, 150):
        base = [f"w{x}" for x in rng.integers(0, 500, length)]
        for _ in range(12):
            w = list(base)
            for _ in range(int(rng.integers(0, max(2, length // 20)))):
                w[int(rng.integers(0, length))] = f"n{int(rng.integers(0, 999))}"
            texts.append(" ".join(w[int(rng.integers(0, 3)) :]))
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in shingles.near_duplicates(docs_of(spark, texts), n=n, percent=percent).collect()}
    assert got == brute_jaccard(list(range(len(texts))), texts, n, percent)
    kept = shingles.one_of_each(docs_of(spark, texts), n=n, percent=percent)
    assert sorted(r["doc_id"] for r in kept.collect()) == sorted(i for i, (_, c) in got.items() if i == c)


def test_jaccard_of_all_documents_equals_brute_force(spark):
    docs = table(spark, "/root/testdata/sf0.01", "documents")
    ids, texts = zip(*((r[0], r[1]) for r in docs.select("doc_id", "text").orderBy("doc_id").collect()))
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in queries.op10_ngram_jaccard_join(spark, "/root/testdata/sf0.01").collect()}
    assert got == brute_jaccard(list(ids), texts, 4, 85)


def test_jaccard_of_crowded_lists(spark, monkeypatch):
    """Long lists in parts and blocks, lists with a common member dealt, sets in small blocks."""
    for name, value in (("LONG", 7), ("DEALT", 5), ("BLOCK", 6), ("FREQUENT_SHARE", 10**9)):
        monkeypatch.setattr(shingles, name, value)
    monkeypatch.setattr(scratch, "BROADCAST_BYTES", 0)
    rng = np.random.default_rng(11)
    base, texts = [f"w{x}" for x in rng.integers(0, 300, 120)], []
    for _ in range(70):
        w = list(base)
        for _ in range(int(rng.integers(0, 7))):
            w[int(rng.integers(0, 120))] = f"n{int(rng.integers(0, 40))}"
        texts.append(" ".join(w))
    texts += [" ".join(base[:40] + [f"x{x}" for x in rng.integers(0, 900, 60)]) for _ in range(20)]
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in shingles.near_duplicates(docs_of(spark, texts)).collect()}
    assert got == brute_jaccard(list(range(len(texts))), texts, 4, 85) and len({c for _, c in got.values()}) < len(texts)


def test_jaccard_of_null_and_shared_ids(spark):
    a, b = (" ".join(f"{c}{i}" for i in range(40)) for c in "ab")
    rows = [(None, a), (None, a + " x"), (1, a + " y"), (1, b), (2, a + " z"), (3, b + " z"), (4, "c d e")]
    got = shingles.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert sorted((str(r["doc_id"]), r["n_shingles"], str(r["component_id"])) for r in got) == sorted(
        [("None", 37, "None"), ("None", 38, "None"), ("1", 38, "1"), ("1", 37, "1"), ("2", 38, "1"), ("3", 38, "1"), ("4", 1, "4")]
    )
    kept = shingles.one_of_each(spark.createDataFrame(rows, "doc_id long, text string"))
    assert sorted(str(r["doc_id"]) for r in kept.collect()) == ["1", "1", "4", "None", "None"]


def test_jaccard_of_nothing(spark):
    assert shingles.near_duplicates(none_of(spark)).count() == 0


def test_sketches_never_rule_out_a_link():
    rng = np.random.default_rng(8)
    for _ in range(200):
        a = np.unique(rng.integers(0, 2**63, int(rng.integers(6, 900))).astype(np.uint64))
        b = np.unique(np.concatenate([a[rng.random(len(a)) < 0.93], rng.integers(0, 2**63, int(rng.integers(0, 60))).astype(np.uint64)]))
        common = len(np.intersect1d(a, b))
        if 100 * common >= 85 * (len(a) + len(b) - common):
            assert shingles.sketches_allow(shingles.sketch(a), shingles.sketch(b), len(a), len(b), 85)


def test_components_of_a_chain_and_loops(spark):
    edges = [(i, i + 1) for i in range(40)] + [(100, 100), (200, 300), (300, 200)]
    got = {r["node"]: r["component"] for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert {got[i] for i in range(41)} == {0} and got[300] == got[200] == 200 and 100 not in got


# ---------------------------------------------------------------- pipeline


def test_pipeline_stages_keep_their_contracts(spark, sf):
    import corpus_pipeline as p

    assert [n for n, _ in p.STAGES] == ["toxicity", "line dedup", "n-gram Jaccard join", "mixing sources to target weights", "best-fit packing"]
    docs = table(spark, sf, "documents")
    columns, sizes = docs.columns, [docs.count()]
    for _, stage in p.STAGES[:-1]:
        docs = p.materialise(stage(spark, docs, sf), "test")
        assert sorted(docs.columns) == sorted(columns)
        sizes.append(docs.count())
    assert sizes[1] <= sizes[0] and sizes[2] == sizes[1] and sizes[3] < sizes[2]
    assert p.run(spark, sf).count() == p.STAGES[-1][1](spark, docs, sf).count() > 0


def test_pipeline_equals_brute_force_on_odd_rows(spark, tmp_path):
    """All stages over documents with nulls, ties, copies and clashing columns, against plain versions."""
    from distagg import _tokenizer_assets
    from tokenizers import Tokenizer

    import corpus_pipeline as p

    given, labels = (table(spark, "/root/testdata/sf0.001", t) for t in ("documents", "labels"))
    odd = [(10_000 + i, t, None, [None, "a", "b"][i % 3], None) for i, t in enumerate([*ODD, *ODD])]
    odd += [(None, "a row without an id\nof two whole lines", "en", None, 5)]
    docs = given.union(spark.createDataFrame(odd, given.schema))
    for name in ("cuts", "toxic", "list", "size", "body"):  # names that stages use themselves
        docs = docs.withColumn(name, F.lit(7))
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    labels.write.parquet(f"{tmp_path}/labels.parquet")
    docs = table(spark, str(tmp_path), "documents")
    model = toxicity.train(docs, labels)
    mild = {(r["doc_id"]) for r in toxicity.score(docs, model).where("predicted = 0").collect()}
    rows = [(r["doc_id"], r["text"], r["source"]) for r in docs.collect() if r["doc_id"] in mild]
    rows.sort(key=lambda r: (r[0] is None, r[0]))
    texts = lines_left([t or "" for i, t, _ in rows if i is not None]) + [t for i, t, _ in rows if i is None]
    rows = [(i, None if t is None else x, s) for (i, t, s), x in zip(rows, texts)]
    named = [r for r in rows if r[0] is not None]
    classes = brute_jaccard([i for i, *_ in named], [t for _, t, _ in named], 5, 80)
    rows = [r for r in rows if r[0] is None or classes[r[0]][1] == r[0]]
    third = spark.createDataFrame([(i, t, s) for i, t, s in rows], "doc_id long, text string, source string")
    assert sorted(map(str, [r["doc_id"] for r in _staged(p, spark, docs, str(tmp_path), 3)])) == sorted(str(i) for i, *_ in rows)
    taken = {r["doc_id"]: r["taken"] // max(1, r["size"]) for r in mixing.mix(third).collect()}
    tokens = Tokenizer.from_file(_tokenizer_assets.path(p.TOKENIZER))
    want = defaultdict(int)
    mixed = [r["text"] for r in _staged(p, spark, docs, str(tmp_path), 4)]
    assert abs(sum(bool(WORD.search(t or "")) for t in mixed) - sum(taken.values())) <= third.select("source").distinct().count()  # a source's last document is whole or left
    for t in mixed:
        ids = np.array([*tokens.encode(t or "", add_special_tokens=False).ids, 0], "<u4")
        for s in range(0, len(ids), 2048):
            want[(s, len(ids[s : s + 2048]), zlib.crc32(ids[s : s + 2048].tobytes()))] += 1
    got, found = p.run(spark, str(tmp_path)).toPandas(), defaultdict(int)
    for s, n, c in zip(got.start, got.length, got.ids_crc32):
        found[(s, n, c)] += 1
    assert found == want
    got = got.sort_values(["sequence_id", "offset"])
    assert (got.groupby("sequence_id").length.cumsum() - got.length == got.offset).all() and got.groupby("sequence_id").length.sum().max() <= 2048


def _staged(p, spark, docs, folder, stages):
    for _, stage in p.STAGES[:stages]:
        docs = p.materialise(stage(spark, docs, folder), "test")
    return docs.collect()


def test_pipeline_of_an_empty_table(spark, tmp_path, sf):
    import corpus_pipeline as p

    table(spark, sf, "documents").where("false").write.parquet(f"{tmp_path}/documents.parquet")
    table(spark, sf, "labels").where("false").write.parquet(f"{tmp_path}/labels.parquet")
    assert p.run(spark, str(tmp_path)).count() == 0


def test_set_keys_and_pairs_by_columns():
    """Many keys and pairs at once are those made one by one."""
    from itertools import combinations

    sets = [np.unique(np.random.default_rng(i).integers(0, 2**63, i % 5 + 1).astype(np.uint64)) for i in range(40)]
    starts = np.append(0, np.cumsum([len(s) for s in sets]))[:-1]
    assert shingles.set_keys(np.concatenate(sets), starts).tolist() == [shingles.set_key(s) for s in sets]
    assert list(zip(*(c.tolist() for c in shingles._pairs(9)))) == list(combinations(range(9), 2))


@pytest.mark.parametrize("percent", [80, 85])
def test_subsets_stay_within_what_lists_move(percent):
    """Longer lists, as of more documents, do not make a document's entries many times as many."""
    sizes = [(44, 300), (120, 800), (256, 1200), (512, 900), (1024, 300)]

    def entries(limit):
        of = lambda size: size - shingles.need(size, percent) + 1
        return sum(docs * (of(s) * (of(s) + 1) / 2 * (s <= limit) + of(s) * (s > limit * percent // 100)) for s, docs in sizes)

    found = [shingles.boundary(sizes, length, percent) for length in (5.0, 14.0, 60.0, 500.0)]
    assert found == sorted(found) and found[-1] > 0
    assert all(entries(limit) <= shingles.MORE * entries(0) for limit in found)


def test_shuffle_files_go_with_the_table_they_made(spark):
    def files():
        found = spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().getAllFiles()
        return {found.apply(i).getName() for i in range(found.size()) if found.apply(i).getName().startswith("shuffle_")}

    before, kept = files(), spark.conf.get(scratch.FREED, None)
    made = scratch.materialise(spark.range(1000).repartition(8, "id").selectExpr("id % 7 AS k").groupBy("k").count())
    for _ in range(50):
        if not files() - before:
            break
        time.sleep(0.1)
    assert not files() - before
    assert made.count() == 7 and spark.conf.get(scratch.FREED, None) == kept


@pytest.mark.parametrize("most", [None, 3])
def test_short_lists_tell_the_pairs_that_each_tells_alone(monkeypatch, most):
    rng = np.random.default_rng(3)
    sets = []
    for size in rng.integers(20, 700, 60):
        base = rng.integers(0, 2**63, size).astype(np.uint64)
        for _ in range(3):
            other = np.where(rng.random(size) < 0.05, rng.integers(0, 2**63, size).astype(np.uint64), base)
            sets.append(np.unique(np.append(other, rng.integers(0, 2**63, int(size) // 20).astype(np.uint64))))
    rows = []
    for name in range(200):
        group = int(rng.integers(0, 60)) * 3
        members = np.unique(np.concatenate([rng.integers(0, len(sets), int(rng.integers(1, 30))), [group, group + 1, group + 2]])).tolist()
        rows += [(name, name % 2, m, len(sets[m]), m % 7 if name % 3 else 5, m % 2, shingles.sketch(sets[m])) for m in members]
    names = ["list", "part", "key", "n", "component", "block", "sketch"]
    given = pa.table({c: [r[i] for r in rows] for i, c in enumerate(names)}).append_column("lists", pa.nulls(len(rows), pa.list_(pa.int64())))
    told = []
    for short in (0, 128):
        monkeypatch.setattr(shingles, "SHORT", short)
        out = pa.Table.from_batches(list(shingles._untried(85, most)(iter(given.to_batches(max_chunksize=500)))))
        told.append(list(zip(out["a"].to_pylist(), out["b"].to_pylist())))
    assert told[0] == told[1] and told[0]
    calls = []
    whole = shingles.apart_by
    monkeypatch.setattr(shingles, "apart_by", lambda *a: calls.append(1) or whole(*a))
    list(shingles._untried(85, most)(iter(given.to_batches(max_chunksize=10**6))))
    assert 0 < len(calls) <= 30  # by length of lists, not by list

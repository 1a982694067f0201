"""The ten operators on small tables: edge cases and brute-force versions."""

from __future__ import annotations

import hashlib
import itertools
import random
import re
import time
import tracemalloc
import zlib
from collections import Counter
from fractions import Fraction

import numpy as np
import pyarrow as pa
import pytest
from conftest import SMALL
from pyspark.sql import functions as F

from hopfold.llm import common, decontaminate, html_extract, line_dedup, mixing, near_dedup, pii, quality, registry, simple8b, token_counts, tokens, toxicity
from hopfold.llm.tokens import Encoder

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, kept string"
ODD = [
    (1, "one two three four five six seven", "en", "a", 1, "x"),
    (1, "one two three four five six seven", "en", "a", 1, "x"),
    (2, None, None, None, None, None),
    (3, "", "en", "a", 0, None),
    (None, "a text without an id", "en", None, 3, "y"),
    (4, "\n\n \t\n", "en", "b", 5, "y"),
    (5, "long " * 5000 + "end", "en", "b", 9, "y"),
]


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame(ODD, SCHEMA)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.fixture(scope="module")
def bench(spark):
    return spark.createDataFrame([(1, "three four five"), (2, None), (3, ""), (None, "one two")], "item_id long, text string")


def labels_of(spark):
    return spark.createDataFrame([(1, 0, 0), (5, 1, 1)], "doc_id long, quality int, toxic int")


def runs(spark, docs, bench):
    pages = docs.selectExpr("doc_id as page_id", "lang as url", "text as html", "kept")
    return {
        "1": lambda: token_counts.token_counts(docs),
        "2": lambda: decontaminate.contamination(docs, bench),
        "3": lambda: line_dedup.dedup_lines(docs),
        "4": lambda: quality.judge(docs),
        "5": lambda: pii.with_surrogates(docs, "k"),
        "6": lambda: html_extract.main_text(pages),
        "7": lambda: near_dedup.near_duplicates(docs),
        "8": lambda: toxicity.toxicity(docs, labels_of(spark)),
        "9": lambda: simple8b.encode_and_read(docs),
        "10": lambda: mixing.mix_order(docs),
    }


@pytest.mark.parametrize("op", [str(k) for k in range(1, 11)])
def test_odd_rows_and_empty_tables(spark, odd, empty, bench, op):
    got = runs(spark, odd, bench)[op]().collect()
    assert op == "1" or len(got) == len(ODD)
    assert runs(spark, empty, bench)[op]().collect() == []


def test_odd_rows_keep_their_columns(spark, odd, bench):
    for out in (quality.keep_good(odd), near_dedup.drop_near_duplicates(odd), decontaminate.drop_contaminated(odd, bench), mixing.mixed(odd, 2)):
        assert out.columns == odd.columns
    assert mixing.mixed(odd, 2).count() == len(ODD)


@pytest.mark.parametrize("name", sorted(registry.ORACLES))
def test_query_equals_sql(spark, duck, name):
    df = registry.QUERIES[name](spark, SMALL)
    cols = sorted(df.columns)
    r = duck.execute(registry.ORACLES[name])
    names = [x[0] for x in r.description]
    assert sorted(names) == cols
    want = sorted((tuple(row[names.index(c)] for c in cols) for row in r.fetchall()), key=repr)
    assert sorted((tuple(x[c] for c in cols) for x in df.collect()), key=repr) == want


def test_quality_rejects_table_and_menu_fragments(spark):
    prose = " ".join(f"the word{k} of" for k in range(10))
    menu = "\n".join(f"the word{k} | of part{k}" for k in range(10))  # 0.2 symbols a word: at the bound
    table = "\n".join(f"the word{k} | of part{k} | item{k}" for k in range(10))  # 2 of 7 words are symbols
    docs = spark.createDataFrame([(1, prose), (2, menu), (3, table)], "doc_id long, text string")
    assert {r["doc_id"]: r["kept"] for r in quality.judge(docs).collect()} == {1: True, 2: True, 3: False}
    assert sorted(r["doc_id"] for r in quality.keep_good(docs).collect()) == [1, 2]


def test_encoder_equals_the_library():
    enc = Encoder(remembered=50)
    rng = random.Random(3)
    alphabet = " \n\t\r\x0b\x1c\x85\xa0  ab'sét1²!.,<|endoftext|>x中🙂‍́"
    for _ in range(4000):
        s = "".join(rng.choice(alphabet) for _ in range(rng.randint(0, 16)))
        assert enc.encode(s) == enc.lib.encode(s, add_special_tokens=False).ids


def test_columns_of_texts_equal_the_library():
    enc = Encoder(remembered=50)
    rng = random.Random(5)
    parts = [" ", " ", " ", "\n", "\n\n", "\n\n\n", "  ", "\t", "\x00", "\x02", "\x03", "\x1d", "\u3000", "ab", "Ab's", "sét", "12,", "x.", "<", "<|endoftext|>", "中", "🙂", "don't", "\x031"]
    for _ in range(150):
        texts = [rng.choice([None, "", "".join(rng.choice(parts) for _ in range(rng.randint(0, 14)))]) for _ in range(rng.randint(0, 30))]
        want = [enc.lib.encode(t or "", add_special_tokens=False).ids for t in texts]
        column = pa.array(["skipped", *texts], pa.string())[1:]
        ids, counts = enc.column(column, 2)
        assert counts.tolist() == [len(x) + 1 for x in want] and enc.counts(column).tolist() == [len(x) for x in want]
        assert ids.tolist() == [i for x in want for i in [*x, 2]]


def test_runs_of_texts_equal_the_whole_column(monkeypatch):
    monkeypatch.setattr(tokens, "_PLACES", 5)
    enc = Encoder()
    texts = pa.array(["skipped", None, "", "a b c d e f g h i", "x y", "z", "a b c", "", "k l m n", None], pa.string())[1:]
    runs = list(enc.columns(texts, 2))
    assert len(runs) > 3 and all(len(ids) == counts.sum() for ids, counts in runs)
    assert np.concatenate([c for _, c in runs]).tolist() == [len(enc.encode(t)) + 1 for t in texts.to_pylist()]
    assert np.concatenate([i for i, _ in runs]).tolist() == [i for t in texts.to_pylist() for i in [*enc.encode(t), 2]]
    assert list(enc.columns(texts[:0], 2)) == []


def test_places_of_ids_of_a_batch_are_not_held_at_once():
    enc = Encoder()
    texts = pa.array([" ".join(["ab cd ef gh"] * 250)] * 2900, pa.string())  # 8 MB, few distinct pieces
    enc.counts(texts[:1])
    tracemalloc.start()
    try:
        held, sizes, at, _ = enc._coded(texts, b"")
        sized = tracemalloc.get_traced_memory()[1]
        del held, sizes, at
        tracemalloc.reset_peak()
        n = sum(b.column(3)[0].as_py() for b in simple8b.blocks(iter([pa.RecordBatch.from_arrays([pa.array(range(2900), pa.int64()), texts], names=["doc_id", "text"])]), enc))
        most = tracemalloc.get_traced_memory()[1]
    finally:
        tracemalloc.stop()
    assert n == int(enc.counts(texts).sum()) + 2900
    assert most < sized + 20e6, (most, sized)  # eight bytes for each of 2.9 million ids are 23 MB


def test_runs_of_a_batch_are_bounded_and_whole():
    texts = pa.array(["skipped", "abc", None, "", "d" * 9, "ef", "g", None], pa.string())[1:]
    runs = list(common.runs_of(pa.RecordBatch.from_arrays([texts], names=["text"]), 0, 4))
    assert [r.column(0).to_pylist() for r in runs] == [["abc", None, ""], ["d" * 9], ["ef", "g", None]]
    assert list(common.runs_of(pa.RecordBatch.from_arrays([texts[:0]], names=["text"]), 0, 4)) == []


def test_token_files_round_trip(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    lib = Encoder().lib
    start, want = 0, {}
    for r in sorted(docs.collect(), key=lambda r: r["doc_id"]):
        ids = np.array([*lib.encode(r["text"] or "", add_special_tokens=False).ids, simple8b.END_ID], "<u4")
        want[r["doc_id"]] = (start, len(ids), zlib.crc32(ids.tobytes()))
        start += len(ids)
    got = {r["doc_id"]: (r["start"], r["n_tokens"], r["ids_crc32"]) for r in simple8b.encode_and_read(docs).collect()}
    assert got == want
    lengths = [n - 1 for _, n, _ in want.values()]
    sums = {r["n_tokens"]: r for r in token_counts.token_counts(docs).collect()}
    assert sorted(sums) == sorted(set(lengths))
    for limit, r in sums.items():
        assert r["n_docs"] == lengths.count(limit)
        assert (r["docs_from"], r["tokens_from"]) == (sum(x >= limit for x in lengths), sum(x for x in lengths if x >= limit))
        assert r["truncated_total"] == sum(min(x, limit) for x in lengths)
    table = token_counts.token_counts(docs)
    for limit in (0, 1, 57, 1000, 10**6):
        assert token_counts.truncated_total(table, limit) == sum(min(x, limit) for x in lengths)
    for q in (0.0, 0.1, 0.5, 0.99, 1.0):
        assert token_counts.length_quantile(table, q) == min(x for x in lengths if sum(y <= x for y in lengths) >= q * len(lengths))


@pytest.mark.parametrize("block", [1, 7, 100])
def test_blocks_hold_whole_documents(spark, monkeypatch, block):
    monkeypatch.setattr(simple8b, "BLOCK", block)
    rng = random.Random(block)
    rows = [(k, " ".join(["word"] * rng.randint(0, 30))) for k in range(90)]
    path = simple8b.new_path(spark, "small-blocks")
    simple8b.write(spark.createDataFrame(rows, "doc_id long, text string"), path, parts=3)
    held = sorted(simple8b.read(spark, path).collect(), key=lambda r: (r["part"], r["block"]))
    assert [d for r in held for d in r["doc_ids"]] == list(range(90))
    assert all(sum(r["counts"][:-1]) < block <= sum(r["counts"]) or r["block"] == max(x["block"] for x in held if x["part"] == r["part"]) for r in held)
    got = simple8b.decoded(spark, path).orderBy("doc_id").collect()
    assert [r["n_tokens"] for r in got] == [c for r in held for c in r["counts"]]


def test_word_code_round_trip():
    rng = np.random.default_rng(1)
    for _ in range(150):
        docs = [rng.integers(0, 2 ** int(rng.integers(0, 65)), size=int(rng.integers(0, 400)), dtype=np.uint64) for _ in range(int(rng.integers(1, 6)))]
        docs = [np.where(rng.random(len(d)) < rng.random(), np.uint64(0), d) for d in docs]
        words, offsets, escapes = simple8b.pack(np.concatenate(docs), np.array([len(d) for d in docs]))
        for k, d in enumerate(docs):
            lo, hi = offsets[k], offsets[k + 1] if k + 1 < len(docs) else len(words)
            assert (simple8b.unpack(words[lo:hi], [e - lo for e in escapes if lo <= e < hi]) == d).all()


def shingles(text):
    w = (text or "").lower().split()
    return frozenset([tuple(w)] if 0 < len(w) < 5 else [tuple(w[i : i + 5]) for i in range(len(w) - 4)])


def test_near_duplicates_equal_brute_force(spark):
    rng = random.Random(5)
    voc = [f"w{i}" for i in range(3000)]
    shared = [rng.choice(voc) for _ in range(150)]
    docs = [shared + [rng.choice(voc) for _ in range(25)] for _ in range(60)]  # a passage in common, no links
    base = [rng.choice(voc) for _ in range(200)]
    for _ in range(60):
        d = list(base)
        for _ in range(rng.randint(0, 5)):
            d[rng.randrange(200)] = rng.choice(voc)
        docs.append(d)
    docs += [[rng.choice(voc) for _ in range(rng.randint(1, 12))] for _ in range(20)] + [docs[3], docs[70], [], ["a"], ["A"]]
    rows = [(k * 3 + 1, " ".join(d)) for k, d in enumerate(docs)] + [(1, " ".join(docs[0]))]
    sets = {k: shingles(t) for k, t in rows}
    parent = {k: k for k in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in itertools.combinations(sets, 2):
        i, u = len(sets[a] & sets[b]), len(sets[a] | sets[b])
        if i and 100 * i >= 85 * u:
            x, y = find(a), find(b)
            parent[max(x, y)] = min(x, y)
    got = near_dedup.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert len(got) == len(rows)
    for r in got:
        assert (r["component_id"], r["n_shingles"], r["kept"]) == (find(r["doc_id"]), len(sets[r["doc_id"]]), find(r["doc_id"]) == r["doc_id"])


def test_texts_under_one_id_are_one_node(spark):
    rng = random.Random(8)
    x, y = ([f"{c}{rng.randrange(10**6)}" for _ in range(60)] for c in "xy")
    near = lambda w: " ".join([*w[:-1], "other"])
    rows = [(5, " ".join(x)), (5, " ".join(y)), (7, near(x)), (9, near(y)), (3, " ".join(y)), (2, "z " * 9), (2, "v w x y z a b"), (4, "v w x y z a b")]
    got = near_dedup.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert sorted((r["doc_id"], r["component_id"], r["kept"]) for r in got) == [(2, 2, True), (2, 2, True), (3, 3, True), (4, 2, False), *[(5, 3, False)] * 2, (7, 3, False), (9, 3, False)]


def test_members_of_a_hub_are_dealt_to_several_tasks(spark, monkeypatch):
    monkeypatch.setattr(near_dedup, "HUB_MEMBERS", 3)
    base = [f"w{k}" for k in range(120)]
    rows = [(k, " ".join([*base, f"end{k}"])) for k in range(40)]
    got = near_dedup.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert {r["component_id"] for r in got} == {0} and len(got) == 40


def test_shared_passages_make_few_candidate_pairs(spark):
    """Documents of one base and four of forty passages: alike, but no links; only pairs close to the bound are compared."""
    rng = random.Random(4)
    words = lambda n, c: [f"{c}{rng.randrange(10**6)}" for _ in range(n)]
    base, passages = words(60, "b"), [words(20, "p") for _ in range(40)]
    rows = [(k, " ".join([*base, *itertools.chain(*rng.sample(passages, 4)), *words(6, "o")])) for k in range(400)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    sets = [shingles(t) for _, t in rows]
    close = sum(len(a & b) * 100 >= 70 * len(a | b) for a, b in itertools.combinations(sets, 2))
    texts = near_dedup._texts(docs)
    open_rows = near_dedup.stage(texts.select("doc_id", "t", F.col("doc_id").alias("component")), "open")
    found = near_dedup._prefix_pairs(open_rows, texts, 5, 85).count()
    linked = sum(len(a & b) * 100 >= 85 * len(a | b) for a, b in itertools.combinations(sets, 2))
    assert linked <= found <= close


def test_sieve_loses_no_key(spark):
    rows = spark.range(20_000).select(F.col("id").alias("doc_id"), (F.col("id") * 7).alias("t"))
    keys = near_dedup.stage(rows.where("doc_id % 9 = 0"), "keys")
    got = {r["doc_id"] for r in common.sieved(rows, keys, ["doc_id", "t"]).collect()}
    want = {k for k in range(20_000) if k % 9 == 0}
    assert want <= got and len(got) < len(want) + 2500


def test_pipeline_drops_copies_from_four_fifths_on(spark):
    import corpus_pipeline as cp

    base = [f"w{k}" for k in range(104)]  # 100 shingles
    near, far = [*base[:94], *[f"x{k}" for k in range(10)]], [*base[:90], *[f"y{k}" for k in range(14)]]  # 90 and 86 of 100 in common: 0.818 and 0.754
    rows = [(k, " ".join(d)) for k, d in enumerate((base, near, far))]
    assert 100 * len(shingles(rows[0][1]) & shingles(rows[1][1])) < near_dedup.PERCENT * len(shingles(rows[0][1]) | shingles(rows[1][1]))
    got = cp.near_duplicates(spark, spark.createDataFrame(rows, "doc_id long, text string"), SMALL).collect()
    assert sorted(r["doc_id"] for r in got) == [0, 2]


@pytest.mark.parametrize("bits, hot", [(32_768, 1 / 5000), (1 << 29, 0.01), (1 << 29, 2.0)])
def test_contamination_equals_brute_force(spark, monkeypatch, bits, hot):
    """Whatever the sieve lets through, and whether frequent shingles are joined by broadcast or not."""
    monkeypatch.setattr(decontaminate, "HOT_SHARE", hot)
    rng = random.Random(2)
    voc = [f"W{i}é" for i in range(40)]
    items = [(k, " ".join(rng.choice(voc) for _ in range(n))) for k, n in enumerate((3, 13, 20, 30, 1))]
    docs = []
    for k in range(40):
        w = [rng.choice(voc) for _ in range(60)]
        it = items[k % 5][1].split()
        docs.append((k, " ".join(w[:30] + it[rng.randint(0, 2) :] + w[30:])))
    word = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    low = lambda t: word.findall(t.translate({c: c + 32 for c in range(65, 91)}))
    got = decontaminate.contamination(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string"), most_bits=bits)
    for r in got.collect():
        w = low(docs[r["doc_id"]][1])
        hit, ids = set(), set()
        for k, t in items:
            iw = low(t)
            for s in range(max(1, len(iw) - 12)):
                win = iw[s : s + 13]
                for p in range(len(w) - len(win) + 1):
                    if w[p : p + len(win)] == win:
                        hit.update(range(p, p + len(win)))
                        ids.add(str(k))
        assert (r["n_words"], r["n_hit"], r["n_items"]) == (len(w), len(hit), len(ids))
        assert r["items_sha256"] == hashlib.sha256(",".join(sorted(ids)).encode()).hexdigest()


def test_surrogates_keep_identity_form_and_distance(spark):
    rows = [(1, "Mrs Anna Smith, a.b9@mail.example.com, +1 (499) 555-6503, 4111 1111 1111 1111, 12.3.4.5 and 1.23.4.5"), (2, "Call +1 499 555 6503 or A.B9@MAIL.example.com"), (3, "no entity here"), (4, None)]
    rows += [(10 + k, f"card {4000000000000000 + 7919 * k} end") for k in range(200)]
    got = {r["doc_id"]: r for r in pii.with_surrogates(spark.createDataFrame(rows, "doc_id long, text string"), "k").collect()}
    one, two = got[1]["text"], got[2]["text"]
    assert got[1]["n_entities"] == 6 and got[3]["text"] == rows[2][1] and got[4]["text"] is None
    for old in ("Smith", "a.b9@", "555-6503", "4111 1111", "12.3.4.5", "1.23.4.5"):
        assert old not in one
    digits = re.sub(r"\D", "", re.search(r"\+[\d ()-]+", one).group())
    assert digits == re.sub(r"\D", "", re.search(r"\+[\d ]+", two).group())
    assert re.search(r"[a-z]\.[a-z]\d@[a-z]+\.example\.com", one).group() == re.search(r"\S+@\S+", two).group()
    card = re.search(r"\d{4} \d{4} \d{4} \d{4}", one).group().replace(" ", "")
    assert sum(sum(divmod(2 * int(c), 10)) if k % 2 else int(c) for k, c in enumerate(reversed(card))) % 10 == 0
    cards = [got[10 + k]["text"] for k in range(200)]
    assert len(set(cards)) == 200 and all(re.fullmatch(r"card \d{16} end", c) for c in cards)


def test_contaminated_rows_go_and_others_keep_all_columns(spark, bench):
    item = " ".join(f"q{k}" for k in range(20))
    rows = [(1, item, "x"), (2, "clean words " * 30, "y"), (None, item + " tail", "z"), (None, "clean", None), (3, None, "n"), (1, "another text under the id", "o"), (4, "", "p")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, __hf_words string")
    items = spark.createDataFrame([(7, item), (8, item)], "item_id long, text string")
    got = decontaminate.drop_contaminated(docs, items)
    assert got.columns == docs.columns
    assert sorted(got.collect(), key=repr) == sorted((r for r in docs.collect() if r["__hf_words"] not in ("x", "z")), key=repr)
    both = [r for r in decontaminate.contamination(docs, items).collect() if r["contaminated"]]
    assert [(r["n_items"], r["items_sha256"]) for r in both] == [(2, decontaminate.items_digest(["8", "7"]))] * 2
    spans = decontaminate.hit_spans(decontaminate.found_windows(docs, items)[1]).collect()
    assert {(r["lo"], r["hi"]) for r in spans} == {(0, 20)}
    none = spark.createDataFrame([], "item_id long, text string")
    assert decontaminate.drop_contaminated(docs, none).count() == len(rows)


def surrogates(spark, texts, key="k"):
    got = pii.with_surrogates(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), key).collect()
    return [r["text"] for r in sorted(got, key=lambda r: r["doc_id"])]


def test_names_keep_person_family_gender_and_capitals(spark):
    got = surrogates(spark, ["Mrs Anna Smith came", "Dr Anna Smith and Mrs Smith", "Mr Otto Smith-Jones", "Dr. Kim Park", "MRS? Mr PETER PARK", "Herr Otto", "Miss Otto Vale, Ms Vale"])
    person = re.fullmatch(r"Mrs (\w+) (\w+) came", got[0]).groups()
    assert got[1] == f"Dr {person[0]} {person[1]} and Mrs {person[1]}" and "Smith" not in "".join(got) and "Anna" not in "".join(got)
    assert person[0].endswith("a") and re.fullmatch(r"Mr \w+ [A-Z]\w+-[A-Z]\w+", got[2])
    kim, park = re.fullmatch(r"Dr\. (\w+en) (\w+)", got[3]).groups()
    peter = re.fullmatch(r"MRS\? Mr ([A-Z]+) ([A-Z]+)", got[4]).groups()
    assert peter[1] == park.upper() and peter[0].endswith("OR")  # a man's given name, capitals kept
    otto = re.fullmatch(r"Herr (\w+)", got[5]).group(1)
    assert got[6].startswith(f"Miss {otto} ") and otto.endswith("en")  # a given name beside forms of both genders


def test_names_keep_their_script(spark):
    got = surrogates(spark, ["г-н Петр Иванов и госпожа Анна Иванова", "κυρία Μαρία Παππά", "今天 王小明先生 来，李丽女士 走", "Mr Łukasz Nowak"])
    assert re.fullmatch(r"г-н [А-Я][а-я]+ор [А-Я][а-я]+ и госпожа [А-Я][а-я]+а [А-Я][а-я]+", got[0]) and "Иванов" not in got[0] and "Петр" not in got[0]
    assert re.fullmatch(r"κυρία [Α-Ω][α-ω]+α [Α-Ω][α-ω]+", got[1]) and "Μαρία" not in got[1]
    assert re.fullmatch(r"今天 [\u4e00-\u9fff]+强先生 来，[\u4e00-\u9fff]+娟女士 走", got[2]) and "王小明" not in got[2] and "李丽" not in got[2]
    assert re.fullmatch(r"Mr [A-Z][a-z]+or [A-Z][a-z]+", got[3]) and "ukasz" not in got[3]


def test_formats_are_kept_and_reserved(spark):
    texts = ["from j.doe+x9@shop.example.net to k@shop.example.net", "via max_m@firma.de", "192.168.4.5 or 8.8.4.4", "DE89 3704 0044 0532 0130 00 ok", "GB00 ABCD 1234 5678 9012 34 not"]
    got = surrogates(spark, texts)
    one, two = re.fullmatch(r"from [a-z]\.[a-z]{3}\+[a-z]\d@(\w+\.example\.net) to [a-z]@(\w+\.example\.net)", got[0]).groups()
    assert one == two and re.fullmatch(r"via [a-z]{3}_[a-z]@\w+\.example", got[1])
    inner, outer = re.fullmatch(r"([\d.]+) or ([\d.]+)", got[2]).groups()
    assert inner.startswith("10.") and 240 <= int(outer.split(".")[0]) <= 254
    iban = re.fullmatch(r"(DE\d\d \d{4} \d{4} \d{4} \d{4} \d\d) ok", got[3]).group(1).replace(" ", "")
    assert int("".join(str(int(c, 36)) for c in iban[4:] + iban[:4])) % 97 == 1 and iban != texts[3][:-3].replace(" ", "")
    assert got[4].startswith("GB") and got[4] != texts[4]
    assert got == surrogates(spark, texts) and got != surrogates(spark, texts, "other") and len(surrogates(spark, texts, "")) == 5


def test_surrogates_stay_distinct_when_draws_collide(spark, monkeypatch):
    letters = "abcdefghijklmnopqrstuvwxyz"
    texts = [f"{c}@x.example.com" for c in letters] + [f"Mr {a.upper()}{b}" for a in letters for b in letters]
    monkeypatch.setattr(pii, "DRAWS", 1)  # one draw for 26 one-letter addresses and 676 names: many collide
    got = surrogates(spark, texts)
    assert len({t.lower() for t in got}) == len(texts) and not {t.lower() for t in got} & {t.lower() for t in texts}
    assert all(re.fullmatch(r"[a-z](\.[0-9a-f]{32})?@\w+\.example\.com", t) for t in got[:26])
    assert all(re.fullmatch(r"Mr [A-Z][A-Za-z]+", t) for t in got[26:])


def test_texts_under_one_id_lose_what_they_share(spark):
    rows = [(1, "a1\na2\na3\nx"), (1, "a1\na2\na3\ny"), (2, "b1\n\t\nb3"), (3, "b1\n \nb3"), (None, "b1\n\nb3")]
    got = {(r["doc_id"], r["text"]): r["n_removed"] for r in line_dedup.dedup_lines(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert sorted(v for (d, _), v in got.items() if d == 1) == [0, 3]
    assert got[None, "b1\n\nb3"] == 0 and got[2, ""] == got[3, ""] == 3


def test_pfair_places_every_document_once(spark):
    rows = [(k, ["a", "b", None][0 if k % 10 < 6 else 1 if k % 10 < 9 else 2]) for k in range(1000)]
    got = mixing.mix_order(spark.createDataFrame(rows, "doc_id long, source string"), block_docs=16).collect()
    assert sorted(r["position"] for r in got) == list(range(1000))
    assert sorted(r["doc_id"] for r in got) == list(range(1000))
    got.sort(key=lambda r: r["position"])
    assert [r["slot"] for r in got] == sorted(r["slot"] for r in got)
    sizes = Counter(s for _, s in rows)
    named = {s: "null" if s is None else f"={s}" for s in sizes}
    slots = mixing.schedule({named[s]: -(-n // 16) for s, n in sizes.items()}, {named[s]: n**0.5 for s, n in sizes.items()})
    for (source, block, slot), same in itertools.groupby(got, key=lambda r: (r["source"], r["block"], r["slot"])):
        assert slots[named[source]][block] == slot
        assert len(list(same)) == min(16, sizes[source] - 16 * block)


def test_long_secrets_are_replaced_to_their_end(spark):
    body = "Ab3" * 300
    rows = [(1, f"token = {body} end"), (2, f"see ghp_{body} end")]
    for r in pii.with_surrogates(spark.createDataFrame(rows, "doc_id long, text string"), "k").collect():
        assert r["n_entities"] == 1 and r["text"].endswith(" end") and body[-9:] + " end" not in r["text"]
        assert len(r["text"]) == len(dict(rows)[r["doc_id"]])


def most_off(slots, blocks, weights):
    """Largest distance of a source from the mix aimed at, after any slot, in blocks: by exact fractions, slot after slot."""
    exact = {s: Fraction(weights[s]) for s in blocks}
    ends = sorted((blocks[s] / exact[s], s) for s in blocks)
    order = dict(sorted((t, s) for s, at in slots.items() for t in at))
    clock, gone, rate, filled, worst = Fraction(0), set(), sum(exact.values()), Fraction(0), Fraction(0)
    sent = dict.fromkeys(blocks, 0)
    for t in range(sum(blocks.values())):
        left = Fraction(1)
        while len(gone) < len(ends) and (ends[len(gone)][0] - clock) * rate <= left:
            v, s = ends[len(gone)]
            left -= (v - clock) * rate
            clock, rate = v, rate - exact[s]
            gone.add(s)
        clock += left / rate if left else 0
        sent[order[t]] += 1
        worst = max(worst, *(abs(sent[s] - min(exact[s] * clock, blocks[s])) for s in blocks))
    return worst


def test_deviation_is_from_the_given_weights_over_long_runs():
    cases = [
        ({"a": 40, "b": 700, "c": 260}, {"a": 1 / 3, "b": 2 / 3, "c": 1e-5}),
        ({"a": 3, "b": 2, "c": 5}, {"a": 3, "b": 2, "c": 5}),
        ({"a": 1, "b": 997, "c": 2}, {"a": 1, "b": 997, "c": 2}),
        ({"a": 900, "b": 300, "c": 300}, {"a": 700_001**0.5, "b": 90_017**0.5, "c": 12**0.5}),
        ({"hot": 500} | {f"s{k}": 3 for k in range(60)}, {"hot": 0.5} | {f"s{k}": 0.5 / 60 for k in range(60)}),
    ]
    for blocks, weights in cases:
        slots = mixing.schedule(blocks, weights)
        assert {s: len(at) for s, at in slots.items()} == blocks
        assert sorted(itertools.chain(*slots.values())) == list(range(sum(blocks.values())))
        assert most_off(slots, blocks, weights) < 1


def test_twenty_thousand_sources_take_seconds():
    rng = random.Random(1)
    blocks = {f"s{k}": rng.randint(1, 9) for k in range(20_000)}
    weights = {s: rng.random() for s in blocks}
    began = time.time()
    slots = mixing.schedule(blocks, weights)
    assert time.time() - began < 20 and sorted(itertools.chain(*slots.values())) == list(range(sum(blocks.values())))


@pytest.mark.parametrize("broadcast", [0, 1_000_000])
def test_slots_of_many_chunks(spark, monkeypatch, broadcast):
    monkeypatch.setattr(mixing, "CHUNK", 4)
    monkeypatch.setattr(mixing, "MOST_BROADCAST", broadcast)
    rows = [(k, "abc"[k % 7 % 3]) for k in range(700)]
    got = mixing.mix_order(spark.createDataFrame(rows, "doc_id long, source string"), weights={"a": 1.0, "b": 2.0, "c": 0.0}, block_docs=8).collect()
    assert sorted(r["position"] for r in got) == list(range(700)) and sorted(r["doc_id"] for r in got) == list(range(700))
    sizes = Counter(s for _, s in rows)
    slots = mixing.schedule({f"={s}": -(-n // 8) for s, n in sizes.items()}, {"=a": 1.0, "=b": 2.0, "=c": 0.0})
    assert all(slots[f"={r['source']}"][r["block"]] == r["slot"] for r in got)
    assert min(slots["=c"]) > max(*slots["=a"], *slots["=b"])


def test_main_text_of_unseen_layouts():
    model = html_extract.default_model()
    good = total = 0
    for page, _ in html_extract.labelled_pages(60, seed=77):
        nodes, events = html_extract.parse(page)
        html_extract.measure(nodes, events)
        p, truth = model.marginals(nodes), html_extract._truth(page, nodes)
        for k, x in enumerate(nodes):
            if x.own and x.tag not in ("title", "style"):
                total += 1
                good += (p[k] >= 0.5) == bool(truth[k])
    assert good / total > 0.97
    page = "<body><nav><a href=x>Home</a></nav><article><h1>T &amp; U</h1><p>One<p>Two <b>bold<br>line</article><div class='comments'><p>hi there</p></div><footer>(c)</footer>"
    assert html_extract.extract(page, model) == "T & U\nOne\nTwo bold line"


@pytest.mark.parametrize(
    "page, want",
    [
        ("<article><p title=it's>Hello there</p></article>", "Hello there"),
        ("<article><p title='a>b' data-x=\"c>d\">Hello there</p><p a= b=>More</p></article>", "Hello there\nMore"),
        ("<article><p>See <a href=/x/>this link</a> and a < b.</p><script x>if (a</b/) '</p>'</script ><p>End", "See this link and a < b.\nEnd"),
        ("<article><!-- <p>no</p> --><header><h1>The title</h1></header><p>One</p><!--><p>Two</p></article><p class=ad>buy", "The title\nOne\nTwo"),
        ("<html><body><h1>The title</h1><p>One two three four five.</p><p>Six seven eight.</p><footer>(c) us</footer></body></html>", "The title\nOne two three four five.\nSix seven eight."),
        ("<p>One two three four five.<p>Six &lt;seven&gt; eight.", "One two three four five.\nSix <seven> eight."),
        ("plain words  without\ntags", "plain words without tags"),
        ("<body>", ""),
    ],
)
def test_markup_never_leaks_and_plain_layouts_have_text(page, want):
    assert html_extract.extract(page, html_extract.default_model()) == want


def test_page_query_equals_extraction_page_by_page(spark):
    pages = spark.read.parquet(f"{SMALL}/pages.parquet")
    model = html_extract.default_model()
    got = {r["page_id"]: (r["url"], r["text"], r["n_chars"]) for r in registry.QUERIES["op6_html_main_text"](spark, SMALL).collect()}
    for r in pages.collect():
        text = html_extract.extract(r["html"], model)
        assert got.pop(r["page_id"]) == (r["url"], text, len(text))
    assert not got


def test_messages_equal_enumeration():
    """Marginals of a small tree against the sum over all labelings."""
    nodes, events = html_extract.parse("<article><p>some words here</p><div class='ad'><p>buy</p></div></article>")
    html_extract.measure(nodes, events)
    m = html_extract.default_model()
    local = [(1.0, 1e-9)] + [(1 - p, p) for p in (1 / (1 + np.exp(-sum(m.unary.get(f, 0.0) for f in html_extract.unary_features(x)))) for x in nodes[1:])]
    weight = np.zeros(len(nodes))
    z = 0.0
    for labels in itertools.product((0, 1), repeat=len(nodes)):
        w = 1.0
        for k, x in enumerate(nodes):
            w *= local[k][labels[k]] * (m.pair[x.kind][labels[x.parent]][labels[k]] if k else 1)
        z += w
        weight += w * np.array(labels)
    np.testing.assert_allclose(m.marginals(nodes)[1:], (weight / z)[1:], rtol=1e-6)


def test_toxicity_finds_insults_and_leaves_clean_texts():
    rng = random.Random(1)
    voc = [f"wor{i}" for i in range(400)]
    text = lambda bad: " ".join((["idiot", "blarg"][rng.random() < 0.5] if bad and rng.random() < 0.08 else rng.choice(voc)) for _ in range(80))
    rows = [(text(k % 5 == 0), int(k % 5 == 0)) for k in range(900)]
    model = toxicity.fit([t for t, _ in rows[:600]], [y for _, y in rows[:600]])
    assert "blarg" in model.lexicon.words
    x = np.array([toxicity.features(t, model.lexicon) for t, _ in rows[600:]])
    y = np.array([v for _, v in rows[600:]])
    said = model.score(x) >= toxicity.THRESHOLD
    assert (said & (y == 1)).sum() >= 0.95 * y.sum() and (said & (y == 0)).sum() == 0


def test_training_rows_follow_the_hash_not_the_files(spark):
    rows = [(k, f"text {k} " + "x" * (5000 if k % 9 == 0 else 20)) for k in range(60)]
    marks = spark.createDataFrame([(k, 0, k % 2) for k, _ in rows], "doc_id long, quality int, toxic int")
    got = [toxicity.training_rows(spark.createDataFrame(r, "doc_id long, text string").coalesce(1), marks, most_chars=1000)[0] for r in (rows, rows[::-1])]
    assert got[0] == got[1] and 20 < len(got[0]) and sum(map(len, got[0])) <= 1000 and max(map(len, got[0])) < 100


def test_isotonic_steps_rise():
    rng = np.random.default_rng(0)
    s = rng.normal(size=300)
    at, p = toxicity.fit_isotonic(s, (rng.random(300) < 1 / (1 + np.exp(-2 * s))).astype(float))
    assert (np.diff(at) > 0).all() and (np.diff(p) >= 0).all()


def test_pipeline_stages_follow_their_contracts(spark):
    import corpus_pipeline as cp

    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    left = docs
    for _, fn in cp.STAGES[:-1]:
        out = fn(spark, left, SMALL)
        assert out.columns == docs.columns
        left = out
    ids = sorted(r["doc_id"] for r in left.select("doc_id").collect())
    got = cp.run(spark, SMALL).collect()
    assert sorted(r["doc_id"] for r in got) == ids
    ordered = sorted(got, key=lambda r: r["start"])
    assert [r["start"] for r in ordered] == list(np.cumsum([0, *[r["n_tokens"] for r in ordered]])[:-1])
    lib = Encoder().lib
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    for r in ordered[:40]:
        ids32 = np.array([*lib.encode(texts[r["doc_id"]], add_special_tokens=False).ids, 2], "<u4")
        assert zlib.crc32(ids32.tobytes()) == r["ids_crc32"]

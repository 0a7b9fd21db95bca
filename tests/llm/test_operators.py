import hashlib
import math
import re
import zlib
from collections import Counter

import numpy as np
from bucketjoin import _tokenizer_assets
import pytest
import sentencepiece

from bucketjoin.llm.decontaminate import contaminated
from bucketjoin.llm.personal import _contexts, base_spans
from bucketjoin.llm.registry import QUERIES

SF = "/root/testdata/sf0.001"
WORD = re.compile(rb"[^\x20\x09-\x0D]+")


def words(text):
    return WORD.findall(re.sub(rb"[A-Z]", lambda m: m[0].lower(), (text or "").encode()))


@pytest.fixture(scope="module")
def docs(spark):
    return {r.doc_id: r.text for r in spark.read.parquet(f"{SF}/documents.parquet").collect()}


def test_set_join_equals_brute_force(spark, docs):
    sets = {}
    for d, t in docs.items():
        w = words(t)
        sets[d] = {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())
    root = {d: d for d in docs}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    ids = sorted(docs)
    for i, a in enumerate(ids):
        for b in ids[i + 1 :]:
            both = len(sets[a] & sets[b])
            if both and 100 * both >= 75 * len(sets[a] | sets[b]):
                x, y = sorted((find(a), find(b)))
                root[y] = x
    want = {d: (len(sets[d]), find(d)) for d in docs}
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in QUERIES["op3_ngram_jaccard_join"](spark, SF).collect()} == want


def test_neighbours_recall(spark):
    rows = spark.read.parquet(f"{SF}/embeddings.parquet").collect()
    ids = np.array([r.vec_id for r in rows])
    x = np.array([r.embedding for r in rows], np.float64)
    got = {}
    for r in QUERIES["op4_nearest_neighbours"](spark, SF).orderBy("query_id", "rank").collect():
        got.setdefault(r.query_id, []).append((r.vec_id, r.score))
    hit = 0
    queries = [i for i in ids if i % 20 == 0]
    assert sorted(got) == sorted(queries)
    for q in queries:
        score = x @ x[ids == q][0]
        near = [ids[i] for i in np.lexsort((ids, -score)) if ids[i] != q][:20]
        hit += len(set(near) & {v for v, _ in got[q]})
        assert len(got[q]) == 20
        assert all(abs(s - score[ids == v][0]) < 1e-9 for v, s in got[q])
    assert hit >= 0.9 * 20 * len(queries)


def test_language_model_base_and_gain(spark, docs):
    held = {d: zlib.crc32(str(d).encode()) % 10 == 0 for d in docs}
    tokens = {d: [*words(t), None] for d, t in docs.items()}
    c = Counter(w for d, t in tokens.items() if not held[d] for w in t)
    n, v = sum(c.values()), len(c)
    total = Counter()
    for r in QUERIES["op7_language_model"](spark, SF).collect():
        t = tokens[r.doc_id]
        assert (r.held_out, r.n_tokens, r.n_known, r.train_tokens) == (held[r.doc_id], len(t), sum(c[w] > 0 for w in t), n)
        assert math.isclose(r.base_score, sum(math.log10((c[w] + 0.1) / (n + 0.1 * (v + 1))) for w in t), rel_tol=1e-9)
        if r.held_out:
            total["base"] += r.base_score
            total["model"] += r.score
    assert total["model"] > total["base"]


def test_personal_data_base(spark, docs):
    for r in QUERIES["op9_personal_data"](spark, SF).collect():
        base = base_spans(docs[r.doc_id] or "")
        n = Counter(k for k, _, _ in base)
        assert [r.n_email, r.n_ip, r.n_card, r.n_phone] == [n[k] for k in range(4)]
        spelled = ",".join(f"{('email', 'ip', 'card', 'phone')[k]}:{s}:{e}" for k, s, e in sorted(base))
        assert r.base_sha256 == hashlib.sha256(spelled.encode()).hexdigest()
        assert set(spelled.split(",")) <= set(r.spans.split(","))


def test_pieces_equal_the_library(spark, docs):
    lib = sentencepiece.SentencePieceProcessor(model_file=str(_tokenizer_assets.path("piece_bpe_32k.model")))
    for r in QUERIES["op6_sentencepiece"](spark, SF).collect():
        ids = lib.encode(docs[r.doc_id] or "")
        assert (r.n_tokens, r.ids_crc32) == (len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))


def test_quality_beats_chance_on_held_out_rows(spark):
    labels = {r.doc_id: r.quality for r in spark.read.parquet("/root/testdata/sf0.01/labels.parquet").collect()}
    rows = [r for r in QUERIES["op10_quality"](spark, "/root/testdata/sf0.01").collect() if r.held_out and r.doc_id in labels]
    right = sum(r.predicted == labels[r.doc_id] for r in rows)
    most = max(Counter(labels[r.doc_id] for r in rows).values())
    print("quality held out", right, most, len(rows))
    assert right > most


def test_reparameterised_items_are_caught(spark):
    item = "A train leaves the station with 40 passengers and travels 120 km before lunch, then another 40 people join it at noon"
    other = item.replace("40", "55").replace("120", "300")
    wrong = item.replace("with 40", "with 55")
    bench = spark.createDataFrame([(1, item), (2, None), (3, "")], "item_id long, text string")
    d = spark.createDataFrame([(1, item), (2, f"Some words first. {other}. And more."), (3, "nothing of the kind here at all"), (4, None), (5, wrong)], "doc_id long, text string")
    got = {(r.doc_id, r.item_id) for r in contaminated(d, bench).collect()}
    assert (1, 1) in got and (2, 1) in got and not {x for x in got if x[0] in (3, 4)}


def test_a_value_edited_in_one_of_two_places_is_caught(spark):
    item = "A train leaves the station with 40 passengers and travels 120 km before lunch, then another 40 people join it at noon"
    near = "We count 40 red and 40 blue cups on the long table before the guests come in for their tea and some cake"
    bench = spark.createDataFrame([(1, item), (2, near)], "item_id long, text string")
    texts = [item, item.replace("with 40", "with 55"), near.replace("40 red", "55 red"), item.replace("40", "55").replace("120", "300")]
    d = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {(r.doc_id, r.item_id): (r.matched, r.windows, r.reparameterised) for r in contaminated(d, bench).collect()}
    # in doc 2 the three windows that hold both 40s give one value two
    assert got == {(0, 1): (15, 15, False), (1, 1): (15, 15, True), (2, 2): (13, 16, True), (3, 1): (15, 15, True)}


def test_short_and_slot_rich_items_are_caught(spark):
    items = {
        1: "3 5 8 13 21 34 55 89 144 233",
        2: "Anna Bert Carla Dora Emil Frida Gustav Hanna Ida",
        3: "Wombat",
        4: "Purple 7",
        5: "Which planet is nearest to the sun",
        6: "\nHow deep is the lake\t",
        7: "Which 7 planets circle the sun",
        8: "Add 12 to 35 and 7 to 3 and 9 to 4 of Anna Bert Carla Dora Emil Frida Gustav Hanna Ida Jens Karl Lena Mona",
    }
    docs = {d: f"so far q1 {t.strip()} and no more" for d, t in items.items()}
    docs |= {17: "Q1 Which 9 planets circle the sun, said he", 18: items[8].replace("12", "13").replace("Ida", "Olga").replace("Mona", "Nora"), 19: "purple 8 and 3 5 8 13 21 34 56 89 144 233 but How deep is the sea"}
    d = spark.createDataFrame(list(docs.items()), "doc_id long, text string")
    got = {(r.doc_id, r.item_id): (r.coverage, r.reparameterised) for r in contaminated(d, spark.createDataFrame(list(items.items()), "item_id long, text string")).collect()}
    assert got.pop((18, 8))[1]
    # the list of names is an excerpt of item 8 and is found there too, in doc 18 one of its two windows
    assert (got.pop((8, 2)), got.pop((18, 2))) == ((1.0, False), (0.5, False))
    assert got == {(i, i): (1.0, False) for i in items} | {(17, 7): (1.0, True)}


def test_every_verbatim_copy_is_caught(spark):
    rng = np.random.default_rng(5)
    pool = np.array("12 7 3.5 Anna Bert km % + = of tree, Which stone. (red) Blue".split())
    items = ["".join(w + rng.choice([" ", "\n", "  "]) for w in rng.choice(pool, n)) for n in rng.integers(1, 25, 120)]
    bench = spark.createDataFrame(list(enumerate(items)), "item_id long, text string")
    d = spark.createDataFrame([(i, f"some words before {t} some after") for i, t in enumerate(items)], "doc_id long, text string")
    got = {(r.doc_id, r.item_id): (r.coverage, r.reparameterised) for r in contaminated(d, bench).collect()}
    assert {i: got.get((i, i)) for i in range(len(items))} == {i: (1.0, False) for i in range(len(items))}


def test_long_excerpts_are_caught_whatever_their_share(spark):
    w = [f"{a}{b}" for a in ("ba", "ce", "di", "fo", "gu", "ha") for b in ("lt", "mp", "nd", "rk", "st", "va", "we", "xi", "yo", "zu")][:59]
    w[20], w[45] = "40", "17"
    texts = {
        1: w[10:40],
        2: [*w[15:27], "otherwise"],  # 12 words
        3: w[15:28],
        4: ["55" if x == "40" else x for x in w[15:28]],
        5: [*w[:12], "otherwise", *w[13:25], "again", *w[26:38]],  # three runs of 12
        6: [*w[:10], "otherwise", *w[10:20]],  # two occurrences of 10 words each
    }
    d = spark.createDataFrame([(i, "before it " + " ".join(t) + " after it") for i, t in texts.items()], "doc_id long, text string")
    got = {r.doc_id: (r.matched, r.windows, r.run, r.reparameterised) for r in contaminated(d, spark.createDataFrame([(1, " ".join(w))], "item_id long, text string")).collect()}
    assert got == {1: (23, 52, 30, False), 3: (6, 52, 13, False), 4: (6, 52, 13, True)}


def test_surroundings_come_from_whole_texts(spark):
    text = "".join(chr(0x4E00 + i) for i in range(20000))
    d = spark.createDataFrame([*((i, text) for i in range(60)), (60, "short"), (61, None)], "doc_id long, text string")
    got = _contexts(d, d.select("doc_id"))
    assert got[60:] == ["short", ""] and all(len(t) == 2000 and t in text for t in got[:60])
    at = [text.index(t) for t in got[:60]]
    assert min(at) < 3000 and max(at) > 15000

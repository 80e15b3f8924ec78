"""Each corpus operator against plain Python on small rows, and on nulls, empty texts, ties and clashing columns."""

import hashlib
import json
import math
import random
import re
import zlib
from collections import Counter
from html import unescape

import pytest
from pyspark.sql import functions as F

from boundq.llm import components, decontaminate, html, htmltable, licenses, neardup, packing, quality, registry, substring, textscan, toolcalls, toxicity, urlfilter

DATA = "/root/testdata/sf0.001"
LOWER = str.maketrans({chr(i): chr(i + 32) for i in range(65, 91)})
NON_SPACE, WORD = re.compile(r"[^\x20\x09-\x0D]+"), re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
DDL = "doc_id long, text string"
ODD = [None, "", " \n\t ", "Ünï cödé  x", "a" * 5000, "one\x0btwo\x0cthree", "x"]


def texts_of(n=60, seed=1):
    """Rows with copies, near-copies, shared passages, junk and odd texts."""
    rng = random.Random(seed)
    word = lambda: "".join(rng.choice("abcdeé") for _ in range(rng.randint(1, 5)))
    base = [[word() for _ in range(rng.randint(1, 160))] for _ in range(n)]
    shared = [word() for _ in range(70)]
    out = list(ODD)
    for words in base:
        kind = rng.random()
        if kind < 0.2:
            words = list(rng.choice(base))
        elif kind < 0.4:
            words = list(rng.choice(base))
            words[rng.randrange(len(words))] = "edit"
        elif kind < 0.6:
            cut = rng.randrange(len(words) + 1)
            words = words[:cut] + shared[rng.randint(0, 15) :] + words[cut:]
        elif kind < 0.7:
            words = words * 3
        out.append(rng.choice([" ", "\n", "  "]).join(words))
    return out


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(list(enumerate(texts_of())), DDL).repartition(5).cache()


def collected(df, key="doc_id"):
    return {r[key]: r for r in df.collect()}


# -- scanning


def test_words_and_windows():
    import pyarrow as pa

    texts = texts_of()
    for table, pattern in ((textscan.NON_SPACE, NON_SPACE), (textscan.WORDS, WORD)):
        seen = {}
        for c in textscan.chunks(pa.array(texts), lower=True, limit=500):
            c.words(table)
            h = c.hashes()
            for d in range(c.n):
                a, b = c.first[d], c.first[d + 1]
                words = pattern.findall((texts[c.lo + d] or "").translate(LOWER))
                assert [c.word(i).decode() for i in range(a, b)] == words
                for w, x in zip(words, h[a:b].tolist(), strict=True):
                    assert seen.setdefault(w, x) == x
        assert len(set(seen.values())) == len(seen)


# -- 1


def test_url_rules_equal_sql(same_rows):
    same_rows(urlfilter.op1_url_filter, urlfilter.OP1_SQL)


@pytest.mark.parametrize("as_table", [False, True])
def test_url_rules_by_joins_equal_those_by_search(spark, as_table):
    """Rules beyond the size that is broadcast: the same rows; also without rules and without pages."""
    rng = random.Random(4)
    label = lambda: rng.choice("abc")
    rules = [(".".join(label() for _ in range(rng.randint(1, 3))) + rng.choice(["", "/", "/a", "/a/b", "/ü/"]), rng.choice(["allow", "block"])) for _ in range(40)]
    rows = spark.createDataFrame([(i, f"http://{'.'.join(label() for _ in range(rng.randint(1, 4)))}{rng.choice(['', '/', '/a', '/a/b/c', '/ü/x'])}") for i in range(300)] + [(900, None), (901, "")], "page_id int, url string").withColumn("rule", F.lit(1))
    given = spark.createDataFrame(rules, "r string, v string") if as_table else rules
    one, other = (collected(urlfilter.filter_urls(rows, given, max_block_bytes=n), "page_id") for n in (1 << 20, 1))
    assert one == other
    assert len({r["rule"] for r in one.values()}) > 10
    nothing = spark.createDataFrame([], "r string, v string")
    assert {r["verdict"] for r in urlfilter.filter_urls(rows, nothing).collect()} == {"allow"}
    assert urlfilter.filter_urls(rows.limit(0), given).collect() == []


def test_url_rules_on_odd_urls(spark):
    urls = [None, "", "no scheme", "http://", "HTTP://A.Example.COM/DE/x", "http://a.example.com/de/x?q=/fr/", "x://net/", "x://www.net", "x://www.net/?a", "x://planet/", "x://b.org/fr/1#x", "x://org/fr"]
    rows = spark.createDataFrame([(i, u, "clash") for i, u in enumerate(urls)], "page_id int, url string, host string")
    got = collected(urlfilter.filter_urls(rows, urlfilter.RULES, max_block_bytes=1), "page_id")  # a block for each rule
    assert [got[i]["rule"] for i in range(len(urls))] == [None, None, None, None, None, "example.com/de/", "net/", None, "net/", None, "org/fr/", None]
    assert got[0]["host"] == got[2]["host"] == got[3]["host"] == got[0]["path"] == ""
    assert (got[4]["host"], got[4]["path"]) == ("a.example.com", "/DE/x")
    assert got[6]["verdict"] == "block"
    assert got[0]["verdict"] == "allow"


def test_block_wins_and_collisions_are_confirmed(monkeypatch):
    monkeypatch.setattr(urlfilter, "digests", lambda texts: __import__("numpy").array([len(t) % 3 for t in texts], "u8"))
    monkeypatch.setattr(urlfilter.xxhash, "xxh64_intdigest", lambda t: len(t) % 3)
    store = urlfilter.RuleStore(urlfilter.RuleStore.pack([("abc/", "allow"), ("abc/", "block"), ("def/", "allow"), ("de/x", "block")]))
    assert store.match(["abc", "x.def", "ghi", ""], ["/1", "/", "/", "/"]) == [("abc/", True), ("def/", False), None, None]


# -- 2


def test_packing_holds_every_id_once(spark, docs):
    from tokenizers import Tokenizer

    coder = Tokenizer.from_file(packing.default_vocabulary())
    coder.encode_special_tokens = True
    special = spark.createDataFrame([(900, "<|endoftext|> it's 12 <|endoftext|>")], DDL)
    pieces = packing.pack_documents(docs.unionByName(special), length=64, group_pieces=40, with_ids=True).collect()
    texts = {r["doc_id"]: r["text"] for r in docs.unionByName(special).collect()}
    parts, sequences = {}, {}
    for p in pieces:
        parts.setdefault(p["doc_id"], []).append(p)
        sequences.setdefault(p["sequence_id"], []).append(p)
    for key, text in texts.items():
        ids = [*coder.encode(text or "", add_special_tokens=False).ids, 0]
        own = sorted(parts[key], key=lambda p: p["start"])
        assert b"".join(p["ids"] for p in own) == b"".join(i.to_bytes(4, "little") for i in ids)
        for p in own:
            assert p["doc_tokens"] == len(ids)
            assert p["ids_crc32"] == zlib.crc32(p["ids"])
    for own in sequences.values():
        at = 0
        for p in sorted(own, key=lambda p: p["offset"]):
            assert p["offset"] == at
            at += p["length"]
        assert at <= 64
    fill = sum(p["length"] for p in pieces) / (64 * len(sequences))
    assert fill > 0.93


def test_packing_spreads_null_and_repeated_ids(spark):
    """Rows that can't be told apart are dealt out as others are, and none is lost."""
    rows = spark.createDataFrame([(None, "x y")] * 3000 + [(7, "x y")] * 1000 + [(8, None)], DDL)
    got = packing.pack_documents(rows, group_pieces=400)
    groups = got.groupBy(F.shiftright("sequence_id", 32).alias("g")).agg(F.count(F.lit(1)).alias("n")).collect()
    sizes = [r["n"] for r in groups]
    assert sum(sizes) == 4001
    assert max(sizes) < 600
    assert packing.pack_documents(rows.limit(0)).collect() == []


def test_first_fit_decreasing_equals_plain_search():
    import numpy as np

    rng = random.Random(2)
    sizes = [rng.randint(1, 100) for _ in range(300)]
    bins, offsets = packing.first_fit_decreasing(np.array(sizes), 100)
    room, plain = [], [0] * len(sizes)
    for i in sorted(range(len(sizes)), key=lambda i: -sizes[i]):
        plain[i] = next((b for b, r in enumerate(room) if r >= sizes[i]), len(room))
        if plain[i] == len(room):
            room.append(100)
        room[plain[i]] -= sizes[i]
    assert bins.tolist() == plain
    assert min(offsets) == 0


def test_sequences_are_assembled(spark, docs):
    pieces = packing.pack_documents(docs, length=32, with_ids=True)
    for r in packing.assemble(pieces).limit(20).collect():
        assert len(r["ids"]) == 4 * sum(p["length"] for p in r["parts"])


# -- 3


def test_folding():
    for text in ("idiot", "1d10t", "іdіоt", "ＩＤＩＯＴ!!", "id\u200biot"):
        assert toxicity.fold(text) == " idiot "
    strong = toxicity.Lexicon({" idiot ": 6.0})
    assert strong.features(strong.automaton(), toxicity.fold("ïdïöt"))[0] > 0
    assert toxicity.fold("Élève") == " éiève "
    assert toxicity.fold(None or "") == "  "


def test_toxicity_learns_and_generalises(spark):
    rng = random.Random(4)
    words = "river stone window letter garden winter market signal harbour method".split()
    rows, labels = [], []
    for i in range(400):
        body = [rng.choice(words) for _ in range(rng.randint(5, 80))]
        toxic = i % 5 == 0
        if toxic:
            body.insert(rng.randrange(len(body)), rng.choice(["blorg", "bl0rg", "Blorging", "ВLORG"]))
        elif i % 7 == 0:
            body += ["captain", "blorg"]  # an exception phrase
        rows.append((i, " ".join(body)))
        labels.append((i, int(toxic)))
    docs = spark.createDataFrame([*rows, (1000, None), (1001, "")], DDL)
    known = spark.createDataFrame([*labels, (None, 1), (5, None)], "doc_id long, toxic int")
    lexicon = toxicity.learn(toxicity.labelled_rows(docs, known.where("doc_id % 3 <> 1"), id_col="doc_id", text_col="text", label_col="toxic", max_labelled=10_000))
    got = collected(toxicity.score_toxicity(docs.withColumn("score", F.lit("clash")), lexicon))
    truth = dict(labels)
    assert sum((got[i]["score"] >= 0.7) == bool(truth[i]) for i in truth if i % 3 == 1) > 0.97 * sum(i % 3 == 1 for i in truth)
    assert 0 <= got[1000]["score"] == got[1001]["score"] < 0.3


def test_toxicity_learns_the_same_from_any_partitions(spark):
    rows = [(f"river stone {'captain blorg' if i % 3 else 'blorg window'} letter w{i}", True) for i in range(60)]
    rows += [(f"garden captain blorg market w{i}", False) for i in range(4)] + [(f"old harbour blorg pier w{i}", False) for i in range(4)]
    rows += [(f"signal method winter w{i}", False) for i in range(300)]
    learnt = [toxicity.learn(spark.createDataFrame(spark.sparkContext.parallelize(rows, n), "text string, toxic boolean")) for n in (1, 7, 64)]
    assert learnt[0].weights
    assert "captain blorg" not in learnt[2].exceptions
    assert "harbour biorg" in learnt[0].exceptions or "harbour blorg" in learnt[0].exceptions
    assert learnt[0] == learnt[1] == learnt[2]


def test_toxicity_scores_equal_plain_ones(spark):
    """Every entry at every place by plain search (folding turns l into i), exception phrases left out, the heaviest of a place counted."""
    rng = random.Random(6)
    weights = {" viie ": 3.0, " viii": 2.6, " grub": 4.0, " grubby ": 5.5, " bad word": 2.7}
    lexicon = toxicity.Lexicon(weights, frozenset({"not viie", "viie weather"}), (-2.0, 1.1, 0.7))
    vocabulary = ["vile", "villa", "grub", "grubby", "not", "weather", "bad", "word", "words", "fine", "v1le", "grüb", "VILE"]
    texts = ["", None, "vile", *(" ".join(rng.choice(vocabulary) for _ in range(rng.randint(1, 30))) for _ in range(60)), "vile " * 50_000]

    def plain(text):
        best = {}
        for folded, least in ((toxicity.fold(text or ""), 0.0), (toxicity.fold(text or "").translate(toxicity._ACCENTS), toxicity.STRONG)):
            words = folded.split()
            starts, at = {}, 0
            for i, w in enumerate(words):
                starts[at] = i
                at += len(w) + 1
            for entry, weight in weights.items():
                if weight < least:
                    continue
                for at, i in starts.items():
                    near = {" ".join(words[max(i - 1, 0) : i + 1]), " ".join(words[i : i + 2])}
                    if folded.startswith(entry, at) and not near & lexicon.exceptions:
                        best[at] = max(best.get(at, 0.0), weight)
        raw = sum(best.values())
        z = -2.0 + 1.1 * math.log1p(raw) + 0.7 * math.log1p(100 * raw / (toxicity.fold(text or "").count(" ") + 20))
        return 1 / (1 + math.exp(-z))

    rows = spark.createDataFrame(list(enumerate(texts)), DDL).withColumn("score", F.lit("clash"))
    got = collected(toxicity.score_toxicity(rows, lexicon))
    for i, text in enumerate(texts[:-1]):
        assert got[i]["score"] == pytest.approx(plain(text)), text
    assert got[len(texts) - 1]["score"] > got[0]["score"]
    assert toxicity.score_toxicity(rows.limit(0), lexicon).collect() == []


def test_toxicity_without_labels(spark, docs):
    none = spark.createDataFrame([], "doc_id long, toxic int")
    lexicon = toxicity.learn(toxicity.labelled_rows(docs, none, id_col="doc_id", text_col="text", label_col="toxic", max_labelled=10))
    assert {round(r["score"], 6) for r in toxicity.score_toxicity(docs, lexicon).collect()} == {0.0}


def test_toxicity_on_the_tables(spark):
    data = "/root/testdata/sf0.1"
    got = toxicity.op3_toxicity(spark, data).join(spark.read.parquet(f"{data}/labels.parquet"), "doc_id").where("held_out")
    r = got.agg(F.avg((F.col("predicted") == F.col("toxic")).cast("double")).alias("accuracy"), (F.sum(F.col("predicted") * F.col("toxic")) / F.sum("toxic")).alias("recall")).first()
    assert r["accuracy"] > 0.97
    assert r["recall"] > 0.8


# -- 4


def hit_words(text, items, width=10):
    words = WORD.findall((text or "").translate(LOWER))
    hit, found = [False] * len(words), set()
    for key, item in items:
        own = WORD.findall((item or "").translate(LOWER))
        m = min(width, len(own))
        grams = {tuple(own[i : i + m]) for i in range(len(own) - m + 1)} if m else set()
        for i in range(len(words) - m + 1):
            if tuple(words[i : i + m]) in grams:
                hit[i : i + m] = [True] * m
                found.add(str(key))
    return words, hit, sorted(found)


ITEMS = [(1, "Alpha beta GAMMA delta epsilon zeta eta theta iota kappa lambda mu"), (2, "short item"), (3, None), (10, " . "), (20, "alpha beta gamma delta epsilon zeta eta theta iota kappa")]


@pytest.mark.parametrize("block", [1, 1 << 20])
def test_decontamination_equals_search(spark, docs, block):
    long = "alpha, beta; gamma delta epsilon zeta eta theta iota kappa lambda mu"
    extra = [(500, f"{'before ' * 20}{long} after"), (501, f"{long} x short\nITEM y {long}"), (502, "short  item"), (503, "alpha beta gamma delta epsilon zeta eta theta iota")]
    both = docs.unionByName(spark.createDataFrame(extra, DDL)).withColumn("spans", F.lit(3))
    bench = spark.createDataFrame(ITEMS, "item_id int, text string")
    got = collected(decontaminate.find_contamination(both, bench, max_block_bytes=block))
    for r in both.collect():
        words, hit, items = hit_words(r["text"], ITEMS)
        g = got[r["doc_id"]]
        assert (g["n_words"], g["n_hit"], g["items"]) == (len(words), sum(hit), items)
    kept = collected(decontaminate.decontaminate(both, bench, max_block_bytes=block))
    assert kept[500]["text"].split() == ["before"] * 20 + ["after"]
    assert 502 not in kept
    assert kept[503]["text"] == extra[3][1]


def test_decontamination_of_nothing(spark, docs):
    empty = spark.createDataFrame([], "item_id int, text string")
    assert decontaminate.find_contamination(docs, empty).where("n_hit > 0").count() == 0
    assert decontaminate.find_contamination(docs.where("doc_id < 0"), empty).count() == 0


# -- 5


def test_tool_calls_equal_sql(same_rows):
    same_rows(toolcalls.op5_tool_call_linking, toolcalls.OP5_SQL)


def test_tool_calls_on_odd_turns(spark):
    call = lambda **x: f"<tool_call>{json.dumps(x)}</tool_call>"
    turns = [
        (1, 1, call(id="b", name="answer", arguments={"question": "q", "chars": 3, "z": [1, {"y": 1, "a": "ü"}]}, depends=["a"])),
        (1, 2, call(id="a", name="answer", arguments={"chars": 1.5, "question": "q"}) + "<tool_call>{bad</tool_call>"),
        (1, 3, '<tool_result>{"id":"a","content":{"b":1,"a":null}}</tool_result>'),
        (1, 4, '<tool_result>{"id":"a","content":"second"}</tool_result>'),
        (2, 0, None),
        (2, 1, ""),
        (3, 0, call(id="x", name="answer", depends=["y"]) + call(id="y", name="answer", depends=["x"], arguments=5)),
        (4, 0, call(name="answer")),
    ]
    rows = spark.createDataFrame(turns, "conv_id long, turn long, text string")
    got = {(r["conv_id"], r["call_id"]): r for r in toolcalls.link_tool_calls(toolcalls.read_calls(rows), toolcalls.read_results(rows), toolcalls.sample_schemas(spark)).collect()}
    assert got[1, "b"]["errors"] == ["unknown z"]
    assert (got[1, "a"]["level"], got[1, "b"]["level"], got[3, "x"]["level"]) == (0, 1, -1)
    assert got[1, "a"]["json"] == '{"arguments":{"chars":1.5,"question":"q"},"id":"a","name":"answer","result":{"a":null,"b":1}}'
    assert (got[1, "a"]["n_results"], got[1, "a"]["status"]) == (2, "linked")
    assert got[3, "y"]["errors"] == ["arguments are no object"]
    assert got[4, None]["status"] == "no result"
    assert toolcalls.broken_calls(rows).count() == 1


def brute_levels(needs):
    """Level of each call from {call: calls it needs}."""
    level = {}
    while ready := [c for c, d in needs.items() if c not in level and all(x in level for x in d)]:
        for c in ready:
            level[c] = 1 + max((level[x] for x in needs[c]), default=-1)
    return {c: level.get(c, -1) for c in needs}


@pytest.mark.parametrize("seed", [1, 2])
def test_levels_equal_a_plain_search(spark, seed):
    """A deep chain, one against the order of turns, branches, cycles, and what depends on a cycle."""
    rng = random.Random(seed)
    graphs = {
        1: {f"c{k}": [f"c{k - 1}"] if k else [] for k in range(300)},
        2: {f"c{k}": [f"c{k + 1}"] for k in range(40)},
        3: {f"c{k}": [f"c{x}" for x in {rng.randrange(k + 1) for _ in range(3)} if x < k] for k in range(40)},
        4: {f"c{k}": [f"c{(k + 1) % 5}"] if k < 5 else [f"c{k - 1}"] if k != 8 else [] for k in range(12)},
        5: {"a": ["b", "c"], "b": ["a"], "c": [], "d": ["c", "a"], "e": ["c"], "f": ["f"]},
    }
    rows = [(g, i, 0, c, d) for g, calls in graphs.items() for i, (c, d) in enumerate(calls.items())] + [(6, 0, 0, None, ["x"]), (6, 1, 0, "x", ["nobody"])]
    calls = spark.createDataFrame(rows, "conv_id long, turn long, place int, call_id string, depends array<string>")
    got = {(r["conv_id"], r["call_id"]): r["level"] for r in toolcalls.topological_levels(calls).collect()}
    for g, needs in graphs.items():
        real = {c: [x for x in d if x in needs] for c, d in needs.items()}
        assert {c: got[g, c] for c in needs} == brute_levels(real), g
    assert (got[6, None], got[6, "x"]) == (None, 0)


def test_tool_calls_of_nothing_and_the_joins(spark):
    turns = spark.createDataFrame([], "conv_id long, turn long, text string, level string, tool string")
    out = toolcalls.link_tool_calls(toolcalls.read_calls(turns), toolcalls.read_results(turns), toolcalls.sample_schemas(spark))
    assert out.collect() == []
    plan = toolcalls.op5_tool_call_linking(spark, DATA)._jdf.queryExecution().executedPlan().toString()
    assert "ShuffledHashJoin" in plan
    assert "Python" not in plan


# -- 6


def base_counts(text):
    words = NON_SPACE.findall(text or "")
    lines = [x for x in (text or "").split("\n") if NON_SPACE.search(x)]
    grams = {}
    for i in range(len(words) - 7):
        grams.setdefault(tuple(words[i : i + 8]), []).append(i)
    again = {k for at in grams.values() if len(at) > 1 for i in at for k in range(i, i + 8)}
    return len(words), sum(map(len, words)), sum(c in "#*$%&|<>" for c in text or ""), len(lines) - len(set(lines)), len(again)


def test_quality_counts_equal_plain_ones(spark, docs):
    extra = spark.createDataFrame([(700, "a b\n\na b\n \na b \n# $ %"), (701, "x " * 60), (702, "ab\x1fc é|")], DDL)
    both = docs.unionByName(extra).withColumns({"lang": F.when(F.col("doc_id") % 3 == 0, "en"), "kept": F.lit("clash")})
    got = collected(quality.judge_quality(both))
    for r in both.collect():
        g = got[r["doc_id"]]
        n, chars, symbols, lines, again = base_counts(r["text"])
        assert (g["n_words"], g["word_chars"], g["n_symbols"], g["n_dup_lines"], g["n_repeat_words"]) == (n, chars, symbols, lines, again)
        assert g["base_failed"] == (n < 20 or 100 * again > 30 * n)
        assert not (g["base_failed"] and g["kept"])


def test_quality_keeps_clean_documents_and_rejects_junk(spark):
    data = "/root/testdata/sf0.1"
    got = quality.op6_quality_rules(spark, data).where("not base_failed").join(spark.read.parquet(f"{data}/labels.parquet"), "doc_id")
    share = {r["quality"]: r["s"] for r in got.groupBy("quality").agg(F.avg(F.col("kept").cast("double")).alias("s")).collect()}
    assert share[1] > 0.995
    assert share[0] < 0.1


def test_quality_word_limit_decides_cases(spark):
    data = "/root/testdata/sf0.1"
    got = quality.op6_quality_rules(spark, data).where("not base_failed").join(spark.read.parquet(f"{data}/labels.parquet"), "doc_id")
    assert got.where("quality = 0").count() > 250
    assert got.where("quality = 0 and kept").count() <= 5
    assert got.where("quality = 1").agg(F.avg(F.col("kept").cast("double"))).first()[0] > 0.995


def plain_distances(rows):
    """Both distances of each text, from plain counts: {id: (class distance, word distance)}."""
    group = lambda x: 0 if "a" <= x <= "z" else 1 if "A" <= x <= "Z" else 2 if "0" <= x <= "9" else 3 if x in "\t\n\v\f\r " else 4 if x in ".,;:'\"-()" else 5 if x in "!?" else 6 if x in "#*$%&|<>" else 7 if ord(x) > 127 else 8
    shares, words = {}, {}
    for key, text in rows:
        counts = [0] * 9
        for x in text or "":
            counts[group(x)] += 1
        words[key] = Counter(WORD.findall((text or "").translate(LOWER)))
        shares[key] = [c / max(1, sum(counts)) for c in counts]
    real = [k for k in shares if words[k]]
    every = sum(words.values(), Counter())
    total = every.total()
    medians = []
    for j in range(9):
        steps = sorted(int(round(shares[k][j] * sum(1 for _ in texts[k]), 0)) * quality.BINS // len(texts[k]) for texts in [dict(rows)] for k in real)
        medians.append(steps[(len(steps) - 1) // 2])
    medians = [m / max(1, sum(medians)) for m in medians]
    common = sorted(w for w, n in every.items() if n >= total * 0.002)
    reference = [every[w] / total for w in common]
    reference.append(1 - sum(reference))

    def distance(p, q):
        part = lambda a, b: sum(x * math.log2(x / ((x + y) / 2)) for x, y in zip(a, b, strict=True) if x > 0)
        return math.sqrt(min(1, max(0, (part(p, q) + part(q, p)) / 2)))

    out = {}
    for k in real:
        own = [words[k][w] / words[k].total() for w in common]
        out[k] = (distance(shares[k], medians), distance([*own, 1 - sum(own)], reference))
    return out


def test_quality_distances_equal_plain_ones(spark):
    """Long words and words of other scripts count like any other."""
    rng = random.Random(3)
    vocabulary = ["extraordinarily", "неизвестный", "слово", "中文字符", "the", "of", *("w" * k + "x" for k in range(1, 20))]
    rows = [(k, rng.choice([" ", ", "]).join(rng.choice(vocabulary[: rng.randint(3, len(vocabulary))]) for _ in range(rng.randint(1, 80)))) for k in range(40)]
    rows += [(100, None), (101, "Only Once #1 extraordinarily")]
    got = collected(quality.judge_quality(spark.createDataFrame(rows * 2, DDL).repartition(3)))
    for key, (chars, words) in plain_distances(rows * 2).items():
        assert got[key]["char_distance"] == pytest.approx(chars, abs=1e-6), key
        assert got[key]["word_distance"] == pytest.approx(words, abs=1e-6), key


def test_quality_with_many_languages(spark):
    """A free-form language column: small languages share one reference, and what is collected stays small."""
    rows = [(k, "some words of a small text here " * 4, f"lang-{k}") for k in range(600)] + [(1000 + k, "ein anderer text mit eigenen worten " * 60, "de") for k in range(30)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string").repartition(2)
    found = quality.language_references(docs, min_reference_share=0.1)
    assert {r["lang"] for r in found.select("lang").distinct().collect()} == {"", "de"}
    assert quality.judge_quality(docs).count() == 630
    assert quality.judge_quality(docs.limit(0)).collect() == []


def test_word_limits():
    got = quality.word_limits([("a", 100, 4), ("a", 110, 3), ("a", 90, 3), ("b", 7, 1)], 3.0)
    assert got["a"] == pytest.approx((100.5 + 3 * 10) / quality.BINS)
    assert got["b"] == pytest.approx((7.5 + 3) / quality.BINS)


def test_distance():
    import numpy as np

    p = np.array([[0.5, 0.5, 0], [1, 0, 0]])
    assert quality.js_distance(p, np.array([0.5, 0.5, 0]))[0] == pytest.approx(0)
    assert quality.js_distance(p, np.array([0, 0, 1.0]))[1] == pytest.approx(1)


# -- 7


PAGE = """<!doctype html><html><head><title>no</title><style>p{}</style></head><body><header><a href=/>Home</a></header><div class="cookie-notice">We use cookies</div>
<nav><ul><li><a href="/a">A</a></ul></nav><article><h1>Title &amp; more</h1><p>First   paragraph
 with <b>bold</b> text.<br>Next<script>var a="</p>"</script><p>Second &lt;one&gt;<div class="ad">Buy now</div><p>Short.</article>
<aside>Side note</aside><section id="comments"><p>Reader says a lot of words here</p></section><form>Name <input></form><footer>&copy; us</footer></body></html>"""


def test_html_extraction():
    tree = html.train_classifier()
    assert html.main_text(PAGE, tree) == "Title & more\nFirst paragraph with bold text. Next\nSecond <one>\nShort."
    for odd in (None, "", "<", "<!--", "<p", "<script>x", "&am"):
        assert html.main_text(odd, tree) in ("", "<", "&am")
    for cut in range(0, len(PAGE), 7):
        assert "cookies" not in html.main_text(PAGE[:cut], tree)


def test_html_without_end_tags():
    seen = lambda page: [b.text for b in html.blocks_of(page)]
    assert seen("<html><head><title>x</title><body><article><p>Main text</p></article>") == ["Main text"]
    assert seen("<head><meta charset=utf-8><title>x</title><style>p{}</style><p>Main text") == ["Main text"]
    assert seen("<head><title>x</title>Main text<p>more") == ["Main text", "more"]
    assert seen("<head><title>x<body><p>Main text") == ["Main text"]
    for tag in ("button", "option", "svg", "iframe", "select", "video"):
        assert seen(f"<body><div>one<{tag}>no</div><p>two</p><{tag}>no</{tag}><p>three") == ["one", "two", "three"] or tag == "iframe"
        assert seen(f"<body><div>one<{tag}>no</div><p>two</p><p>three") == ["one", "two", "three"]
        assert seen(f"<body><{tag}>no<p>two</p>") == ["two"]
    assert seen("<body><div>one<script>var a='<p>no'</div><p>two") == ["one", "two"]


LONG = "word " * 30


@pytest.mark.parametrize(
    ("page", "want"),
    [
        (f"<body class='page with-sidebar'><article><h1>Title</h1><p>{LONG}</p><p>Of.</p></article></body>", ["Title", LONG, "Of."]),
        (f"<body><form id='aspnetForm'><article><h1>Title</h1><p>{LONG}</p></article></form></body>", ["Title", LONG]),
        (f"<body><div class='search-layout'><article><p>{LONG}</p><p>Short one.</p></article></div></body>", [LONG, "Short one."]),
        (f"<body><article><header><h1>The title</h1></header><p>{LONG}</p></article></body>", ["The title", LONG]),
        (f"<body><div>Accept all and close</div><ul><li><a href=a>A</a><li><a href=b>B</a></ul><article><p>{LONG}</p></article><div>Copyright 2024 All rights reserved</div></body>", [LONG]),
        (f"<body><article><p>{LONG}</p><a href='/x'><div>promo words here for you to buy now</div></a><p>{LONG}</p></article></body>", [LONG, LONG]),
        (f"<body><article><p>{LONG}</p><p>All rights reserved.</p></article></body>", [LONG, "All rights reserved."]),
        (f"<body><main><p>{LONG}</p><section class='comments'><article class='comment'><p>{LONG}</p></article></section></main></body>", [LONG]),
    ],
)
def test_html_regions_do_not_swallow_the_article(page, want):
    assert html.main_text(page, html.train_classifier()) == "\n".join(x.strip() for x in want)


def test_html_tree_on_held_out_pages():
    x, y = html.labelled_blocks(htmltable.held_out_pages())
    kept = html.train_classifier().predict(x) >= 0.5
    assert (kept & (y > 0)).sum() / kept.sum() > 0.99  # precision
    assert (kept & (y > 0)).sum() / y.sum() > 0.985  # recall
    full = (kept == y).mean()
    for group in html.GROUPS:  # every group of features decides cases
        blank, _ = html.labelled_blocks(htmltable.held_out_pages(), group)
        assert ((html.train_classifier(without=group).predict(blank) >= 0.5) == y).mean() < full, group


def test_html_deep_and_long_pages():
    tree = html.train_classifier()
    assert len(html.main_text("<div>x" * 20_000, tree).split("\n")) == 20_000
    assert html.main_text("<body><article><p>" + "word " * 300_000, tree).count("word") == 300_000
    assert html.main_text("<div>" * 30_000 + "</p>" * 30_000, tree) == ""


def test_html_on_the_given_pages(spark):
    """All that stands in the article, and nothing else."""
    def plain_text(page):
        body = re.search("<article>(.*?)</article>", page, re.S)[1]
        parts = re.split(r"</?(?:p|h1)>", body)
        return "\n".join(t for x in parts if (t := " ".join(unescape(re.sub("<[^>]*>", lambda m: " " if m[0] == "<br>" else "", x)).split())))

    pages = {r["page_id"]: r["html"] for r in spark.read.parquet(f"{DATA}/pages.parquet").collect()}
    for r in html.op7_html_extraction(spark, DATA).collect():
        assert r["text"] == plain_text(pages[r["page_id"]]), r["page_id"]


def test_html_table(spark):
    none = spark.createDataFrame([], "page_id int, html string")
    assert html.extract_main_text(none).collect() == []
    rows = spark.createDataFrame([(1, PAGE, "clash"), (2, None, ""), (1, PAGE, "")], "page_id int, html string, text string")
    got = html.extract_main_text(rows).collect()
    assert len(got) == 3
    assert {r["n_chars"] for r in got} == {0, len(html.main_text(PAGE, html.train_classifier()))}


# -- 8


def brute_components(rows, words, percent=80):
    sets = {}
    for key, text in rows:
        w = NON_SPACE.findall((text or "").translate(LOWER))
        sets[key] = {tuple(w[i : i + words]) for i in range(len(w) - words + 1)} if len(w) >= words else {tuple(w)} if w else set()
    parent = {k: k for k in sets}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    keys = sorted(sets)
    for i, a in enumerate(keys):
        for b in keys[:i]:
            common = len(sets[a] & sets[b])
            if common and 100 * common >= percent * len(sets[a] | sets[b]):
                x, y = root(a), root(b)
                parent[max(x, y)] = min(x, y)
    return {k: (len(sets[k]), root(k)) for k in keys}


@pytest.mark.parametrize("long_list", [2, 16])
def test_near_duplicates_equal_all_pairs(spark, docs, long_list):
    rng = random.Random(9)
    base = [f"w{rng.randrange(5000)}" for _ in range(150)]
    family = []
    for i in range(60):  # near-copies of one text, at distances around the threshold
        words = list(base)
        for _ in range(rng.randint(0, 7)):
            words[rng.randrange(len(words))] = f"e{rng.randrange(10**6)}"
        family.append((1000 + i, " ".join(words)))
    rows = [(r["doc_id"], r["text"]) for r in docs.collect()] + family
    frame = spark.createDataFrame(rows, DDL).withColumn("component_id", F.lit("clash"))
    got = collected(neardup.near_duplicates(frame, shingle_words=4, long_list=long_list))
    want = brute_components(rows, 4)
    assert {k: (r["n_shingles"], r["component_id"]) for k, r in got.items()} == want
    assert all(r["kept"] == (k == r["component_id"]) for k, r in got.items())


def test_near_duplicates_keep_no_sketches_of_copies(spark):
    """The table with a sketch for every row is gone; rows of one id count once."""
    from pathlib import Path

    from boundq.sources import shared

    texts = [" ".join(f"w{k}x{i % 3}" for k in range(90)) for i in range(30)]
    rows = [(i, t) for i, t in enumerate(texts)] + [(0, texts[0])]
    got = neardup.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert sorted((r["doc_id"], r["component_id"]) for r in got) == sorted((i, i % 3) for i, _ in rows)
    root = Path(shared._root(spark).removeprefix("file://"))
    assert list(root.glob("class-sketches-*"))
    assert not list(root.glob("sketches-*"))


def test_near_duplicates_of_nothing(spark, docs):
    assert neardup.near_duplicates(docs.where("doc_id < 0")).count() == 0
    odd = spark.createDataFrame([(None, "a b c d e"), (1, "a b c d e"), (1, "a b c d e"), (2, None)], DDL)
    got = neardup.near_duplicates(odd).collect()
    assert len(got) == 4
    assert all(r["kept"] for r in got)


def test_components(spark):
    chain = [(i, i + 1) for i in range(40)] + [(100, 7), (200, 201), (201, 201)]
    got = {r["id"]: r["component"] for r in components.connected_components(spark.createDataFrame(chain, "a long, b long")).collect()}
    assert all(got[i] == 0 for i in range(41))
    assert (got[100], got[200], got[201]) == (0, 200, 200)


# -- 9


@pytest.mark.parametrize(("window", "phrase"), [(50, 8), (12, 3)])
def test_substring_dedup_equals_all_windows(spark, docs, window, phrase):
    rows = [(r["doc_id"], r["text"]) for r in docs.collect()]
    got = collected(substring.repeated_words(docs.withColumn("n_words", F.lit("clash")), window=window, phrase=phrase, with_text=True))
    first, want = {}, {}
    for key, text in sorted(rows):
        words = NON_SPACE.findall(text or "")
        gone = [False] * len(words)
        for i in range(len(words) - window + 1):
            if first.setdefault(tuple(words[i : i + window]), key) < key:
                gone[i : i + window] = [True] * window
        want[key] = (len(words), sum(gone), " ".join(w for w, g in zip(words, gone, strict=True) if not g))
    for key, (n, removed, rest) in want.items():
        g = got[key]
        assert (g["n_words"], g["n_removed"], g["kept_sha256"]) == (n, removed, hashlib.sha256(rest.encode()).hexdigest())
        assert g["kept_text"] == (rest if removed else None)


def test_the_automaton_decides():
    """No phrase, no removal; a wrong neighbour of a phrase stops the passage, whatever hashes say."""
    words = [f"w{i}" for i in range(90)]
    passage, other = " ".join(words[:70]).encode(), " ".join([*words[:30], "edit", *words[31:]]).encode()
    tree = substring.Automaton([passage], 50, 8)
    found = tree.covered(b"x y " + passage + b" z", lambda k: True)
    assert found
    assert set(found) == {(4, 4 + len(passage) + 1)}
    assert tree.covered(passage, lambda k: False) == []
    assert tree.covered(other, lambda k: True) == []
    assert tree.covered(b" ".join(passage.split()[1:50]), lambda k: True) == []
    assert substring.Automaton([], 50, 8).covered(passage, lambda k: True) == []
    assert tree.covered(b"x" + passage, lambda k: True) == [(len("xw0") + 1, len(passage) + 2)]


def test_words_go_only_where_the_automaton_finds_a_passage():
    import pyarrow as pa

    text = " ".join(f"v{i}" for i in range(60))
    batch = lambda given: pa.RecordBatch.from_arrays([pa.array([9]), pa.array(["start " + text + " end"]), pa.array([given], pa.list_(pa.struct([("source", pa.int64()), ("passage", pa.string())])))], names=["id", "text", "given"])
    run = substring._locate(50, 8, True)
    removed = lambda given: next(iter(run(iter([batch(given)]))))["n_removed"][0].as_py()
    assert removed([{"source": 3, "passage": text}]) == 60
    assert removed([{"source": 9, "passage": text}]) == 0
    assert removed(None) == 0


@pytest.mark.parametrize("piece", [1, 5, 60])
def test_substring_dedup_by_pieces(spark, piece):
    """Passages cut into pieces, near-copies of near-copies, and a passage inside a document's own repetition."""
    rng = random.Random(8)
    shared = [f"s{i}" for i in range(130)]
    rows = []
    for k in range(40):
        words = [f"r{rng.randrange(500)}" for _ in range(rng.randint(0, 60))]
        part = list(shared[rng.randint(0, 60) : rng.randint(70, 130)]) * rng.choice([1, 1, 2])
        if k % 3 == 0 and part:
            part[rng.randrange(len(part))] = f"edit{k}"
        rows.append((k * 3 % 41, " ".join(words[:20] + part + words[20:])))
    got = collected(substring.repeated_words(spark.createDataFrame(rows, DDL).repartition(4), window=20, phrase=4, piece=piece))
    first = {}
    for key, text in sorted(rows):
        words = text.split()
        gone = [False] * len(words)
        for i in range(len(words) - 19):
            if first.setdefault(tuple(words[i : i + 20]), key) < key:
                gone[i : i + 20] = [True] * 20
        assert got[key]["n_removed"] == sum(gone), key


def test_very_long_texts(spark):
    """One document is larger than all others together."""
    rng = random.Random(5)
    long = " ".join(f"w{rng.randrange(10**6)}" for _ in range(120_000))
    rows = spark.createDataFrame([(1, long), (2, long + " end"), (3, "a few words"), (4, " ".join(long.split()[500:620]))], DDL)
    removed = {r["doc_id"]: r["n_removed"] for r in substring.repeated_words(rows).collect()}
    assert removed == {1: 0, 2: 120_000, 3: 0, 4: 120}
    linked = {r["doc_id"]: r["component_id"] for r in neardup.near_duplicates(rows).collect()}
    assert linked == {1: 1, 2: 1, 3: 3, 4: 4}
    bench = spark.createDataFrame([("x", " ".join(long.split()[70_000:70_020]))], "item_id string, text string")
    assert {r["doc_id"]: r["n_hit"] for r in decontaminate.find_contamination(rows, bench).collect()} == {1: 20, 2: 20, 3: 0, 4: 0}
    judged = {r["doc_id"]: r["n_words"] for r in quality.judge_quality(rows).collect()}
    assert judged == {1: 120_000, 2: 120_001, 3: 3, 4: 120}


def test_substring_dedup_of_odd_rows(spark, docs):
    assert substring.repeated_words(docs.where("doc_id < 0")).count() == 0
    text = " ".join(f"w{i}" for i in range(80))
    odd = spark.createDataFrame([(None, text), (3, text), (5, text), (5, text)], DDL)
    got = sorted((r["doc_id"] or 0, r["n_removed"]) for r in substring.repeated_words(odd).collect())
    assert got == [(0, 0), (3, 0), (5, 80), (5, 80)]


# -- 10


def test_license_scan_equals_search(spark, docs):
    extra = [
        (800, "Released UNDER the MIT License. under the mit license under-the-MIT-license"),
        (801, "Licensed under the Apache License, Version 2.0. CC BY-NC 4.0"),
        (802, "This work is licensed under the GNU General Public License, version 3."),
        (803, "under the mit licenses; apache license version 21; cc by n c; mit mit"),
        (804, "Redistribution and use in source and binary forms, with or"),
    ]
    both = docs.unionByName(spark.createDataFrame(extra, DDL)).withColumn("labels", F.lit("clash"))
    got = collected(licenses.scan_licenses(both))
    phrases = [(t[0], t[1].split()) for t in licenses.TEMPLATES if t[2]]
    for r in both.collect():
        words = WORD.findall((r["text"] or "").translate(LOWER))
        at = [(i, name) for name, p in phrases for i in range(len(words)) if words[i : i + len(p)] == p]
        g = got[r["doc_id"]]
        assert (g["n_words"], g["n_base"], g["base_labels"]) == (len(words), len(at), ",".join(sorted({x for _, x in at})))
        assert (g["first_word"], g["last_word"]) == ((min(at)[0], max(at)[0]) if at else (None, None))
        assert 0 <= g["score"] <= 1
        assert set(filter(None, g["base_labels"].split(","))) <= set(g["labels"].split(","))
    assert (got[800]["labels"], got[801]["labels"], got[802]["labels"], got[803]["labels"], got[804]["labels"]) == ("mit", "apache-2,cc-by-nc", "gpl-3", "", "bsd")
    assert 0 < got[803]["score"] < 1 == got[800]["score"]


def test_license_scan_of_nothing_and_of_repeated_rows(spark):
    text = "word " * 100_000 + "under the MIT license"
    rows = spark.createDataFrame([(1, text), (1, text), (2, None), (3, "")], DDL)
    got = sorted(tuple(r) for r in licenses.scan_licenses(rows).select("doc_id", "n_words", "n_base", "first_word", "labels").collect())
    assert got == [(1, 100_004, 1, 100_000, "mit")] * 2 + [(2, 0, 0, None, ""), (3, 0, 0, None, "")]
    assert licenses.scan_licenses(rows.limit(0)).collect() == []


def test_license_scan_is_native(spark):
    plan = licenses.op10_license_scan(spark, DATA)._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Arrow|Pandas", plan)
    plan = toolcalls.op5_tool_call_linking(spark, DATA)._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Arrow|Pandas", plan)


# -- all


@pytest.mark.parametrize("name", list(registry.queries()))
def test_query_runs_over_the_whole_table(spark, name):
    got = registry.queries()[name](spark, DATA)
    table = {"op1": "pages", "op7": "pages", "op5": "conversations"}.get(name.split("_")[0], "documents")
    rows = spark.read.parquet(f"{DATA}/{table}.parquet")
    want = rows.where("role = 'assistant'").count() if table == "conversations" else rows.count()
    key = {"pages": "page_id", "conversations": None}.get(table, "doc_id")
    assert (got.select(key).distinct().count() if key else got.count()) == want

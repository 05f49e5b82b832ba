"""The training-data operators against brute force, exact round trips and held-out accuracy."""

import hashlib
import random
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from rangesieve.llm import (
    chat_format,
    decontaminate,
    language_id,
    media,
    ngram_join,
    pii,
    queries,
    sentence_spans,
    sentencepiece_codec,
    token_files,
    toxicity,
)

SF = "/root/testdata/sf0.001"
DOC = "doc_id long, text string"


def docs_of(spark, texts, extra=True):
    """Documents with columns whose names clash with what operators use inside."""
    if extra:
        return spark.createDataFrame(
            [(i, t, i, "a", [1], "x") for i, t in enumerate(texts)],
            "doc_id long, text string, n long, id string, ids array<int>, key string",
        )
    return spark.createDataFrame(list(enumerate(texts)), DOC)


def corpus(seed=1, n=120):
    r = random.Random(seed)
    vocab = [f"w{k}" for k in range(150)]
    base = [" ".join(r.choice(vocab) for _ in range(r.randint(1, 80))) for _ in range(n)]
    out = list(base)
    for t in base[:60]:
        w = t.split()
        for _ in range(r.randint(0, 3)):
            c = list(w)
            for _ in range(r.randint(0, max(1, len(c) // 40))):
                c[r.randrange(len(c))] = r.choice(vocab)
            out.append(" ".join(c))
    hot = base[0].split() * 2
    for _ in range(60):
        c = list(hot)
        c[r.randrange(len(c))] = r.choice(vocab)
        out.append(" ".join(c))
    return out + [None, "", "   ", "A", "a", "One two", "ONE\ttwo", base[3], base[3]]


def brute_components(texts, k, num, den):
    sets = []
    for t in texts:
        w = re.findall("[^\x20\x09-\x0d]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        sets.append({tuple(w[i : i + k]) for i in range(len(w) - k + 1)} if len(w) >= k else ({tuple(w)} if w else set()))
    label = list(range(len(texts)))

    def find(x):
        while label[x] != x:
            x = label[x]
        return x

    for i in range(len(texts)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if sets[i] and sets[j] and den * both >= num * len(sets[i] | sets[j]):
                a, b = find(i), find(j)
                label[max(a, b)] = min(a, b)
    return {i: (len(sets[i]), find(i)) for i in range(len(texts))}


@pytest.mark.parametrize("k,t,num,den", [(3, "0.9", 9, 10), (5, "0.8", 4, 5)])
def test_ngram_join_equals_brute_force(spark, k, t, num, den):
    texts = corpus()
    got = ngram_join.ngram_components(docs_of(spark, texts), words=k, threshold=t)
    assert got.columns == ["doc_id", "n_shingles", "component_id"]
    assert {r[0]: (r[1], r[2]) for r in got.collect()} == brute_components(texts, k, num, den)


def test_ngram_join_odd_tables(spark):
    assert ngram_join.ngram_components(spark.createDataFrame([], DOC)).count() == 0
    rows = [(1, "a b c d"), (1, "a b c d"), (1, "x y z q"), (5, "x y z q"), (None, "a b c d"), (None, None), (9, None)]
    got = sorted(map(tuple, ngram_join.ngram_components(spark.createDataFrame(rows, DOC)).collect()), key=repr)
    assert got == sorted([(1, 2, 1), (1, 2, 1), (1, 2, 1), (5, 2, 1), (None, 2, 1), (None, 0, None), (9, 0, 9)], key=repr)


def test_ngram_join_other_ids(spark):
    rows = [("b", "a b c d"), ("a", "a b c d"), ("c", "x y z q"), ("d", None)]
    got = ngram_join.ngram_components(spark.createDataFrame(rows, "doc_id string, text string")).collect()
    assert {r[0]: (r[1], r[2]) for r in got} == {"a": (2, "a"), "b": (2, "a"), "c": (2, "c"), "d": (0, "d")}


def test_keep_one_odd_ids(spark):
    """Null and repeated ids: one row of each component stays, blank texts all stay."""
    same = "one two three four five six seven"
    rows = [(None, same, "p"), (3, same, "q"), (3, same, "r"), (3, "other words are here now for all", "s"), (7, "OTHER words are here now for all", "t"),
            (None, None, "u"), (None, "", "v"), (None, None, "w")]
    out = ngram_join.keep_one(spark.createDataFrame(rows, "doc_id long, text string, name string"))
    got = sorted(r["name"] for r in out.collect())
    assert out.columns == ["doc_id", "text", "name"] and got in (["q", "s", "u", "v", "w"], ["r", "s", "u", "v", "w"])


def test_keep_one_keeps_columns(spark):
    texts = ["one two three four five six seven"] * 3 + ["other words are here now for all"]
    df = docs_of(spark, texts)
    out = ngram_join.keep_one(df)
    assert out.columns == df.columns and sorted(r[0] for r in out.select("doc_id").collect()) == [0, 3]


def brute_overlaps(texts, items):
    words = lambda t: re.findall("[^\x00-\x2f\x3a-\x60\x7b-\x7f]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
    wins = {}
    for i, t in items:
        w = words(t)
        for s in range(max(1, len(w) - 12) if w else 0):
            wins.setdefault(tuple(w[s : s + 13]), set()).add(i)
    out = {}
    for d, t in enumerate(texts):
        w, hit, found = words(t), set(), set()
        for s in range(len(w)):
            for n in range(1, 14):
                who = wins.get(tuple(w[s : s + n])) if s + n <= len(w) else None
                if who:
                    hit |= set(range(s, s + n))
                    found |= who
        out[d] = (len(w), len(hit), sorted(found))
    return out


@pytest.mark.parametrize("block_chars", [10**6, 300])
def test_decontamination_equals_brute_force(spark, block_chars):
    r = random.Random(4)
    vocab = ["Ab", "c9", "dé", "e", "f", "g"]
    items = [(k, " ".join(r.choice(vocab) for _ in range(r.choice([0, 1, 2, 3, 5, 12, 13, 14, 30])))) for k in range(25)] + [(90, None), (91, "")]
    texts = []
    for _ in range(80):
        parts = [r.choice(items)[1] or "" if r.random() < 0.4 else " ".join(r.choice(vocab) + "," for _ in range(r.randint(0, 20))) for _ in range(5)]
        texts.append(" - ".join(parts).upper() if r.random() < 0.2 else " ".join(parts))
    texts += [None, "", "...", texts[0], texts[0]]
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = decontaminate.find_overlaps(docs_of(spark, texts), bench, block_chars=block_chars).collect()
    assert {x[0]: (x[1], x[2], sorted(x[3])) for x in got} == brute_overlaps(texts, items)
    for x in got:
        assert sum(s["last"] - s["first"] + 1 for s in x["spans"]) == x["n_hit"]


def test_decontamination_empty_tables(spark):
    none = spark.createDataFrame([], "item_id long, text string")
    assert decontaminate.find_overlaps(spark.createDataFrame([], DOC), none).count() == 0
    got = decontaminate.find_overlaps(docs_of(spark, ["a b"]), none).collect()
    assert [tuple(x)[:4] for x in got] == [(0, 2, 0, [])]


def test_sentence_spans(spark):
    r = random.Random(2)
    say = lambda: " ".join(r.choice("abcdefghij") * r.randint(1, 4) for _ in range(12)) + "."
    passage = " ".join(say() for _ in range(5))
    own = [[say() for _ in range(4)] for _ in range(4)]
    texts = [" ".join(o[:2]) + " " + passage + "\n" + " ".join(o[2:]) for o in own[:3]] + [" ".join(own[3]), None, "", "word"]
    texts.append(" ".join(own[3]) + " " + " ".join(own[3]))
    got = {x["doc_id"]: x for x in sentence_spans.remove_repeats(docs_of(spark, texts), long_words=40).collect()}
    assert len(got) == len(texts)
    assert got[0]["text"] == texts[0] and got[3]["text"] == texts[3] and got[4]["text"] is None and got[5]["text"] == ""
    for k in (1, 2):
        assert got[k]["n_removed"] == 5 and passage not in got[k]["text"] and all(s in got[k]["text"] for s in own[k])
    assert got[7]["text"].strip() == "" and got[7]["n_removed"] == 8
    assert sentence_spans.remove_repeats(spark.createDataFrame([], DOC)).count() == 0
    for t in ("", "a. b? c!\n\nd", "x" * 500, "... a.\n", "\n\n"):
        assert "".join(sentence_spans.sentences(t)) == t
    long = " ".join(f"t{k}" for k in range(60)) + "."
    two = {x["doc_id"]: x["n_removed"] for x in sentence_spans.remove_repeats(docs_of(spark, [f"A b. {long} C d.", f"E f. {long} G h."])).collect()}
    assert two == {0: 0, 1: 1}


def test_sentence_spans_short_lines_and_clipped(spark):
    """Passages of over 50 words go even where sentence runs do not show them."""
    r = random.Random(8)
    fresh = iter(range(10**6))
    own = lambda n: " ".join(f"o{next(fresh)}" for _ in range(n))
    lines = "\n".join(f"l{3 * k} l{3 * k + 1} l{3 * k + 2}" for k in range(20))
    clipped = " ".join(f"c{k}" + ("." if k in (9, 29, 49) else "") for k in range(60))
    middle = " ".join(f"m{k}" for k in range(51))
    short = " ".join(f"s{k}" for k in range(50))
    texts = []
    for p in (lines, clipped, middle, short):
        texts += [f"{own(9)}\n{p}\n{own(9)}" if p is lines else f"{own(9)} {p} {own(9)}." for _ in range(2)]
    texts += [texts[2].replace("c1 ", "C1\t", 1), " ".join(r.choice("ab") for _ in range(30))]
    got = {x["doc_id"]: x for x in sentence_spans.remove_repeats(docs_of(spark, texts)).collect()}
    assert [got[k]["text"] == texts[k] for k in (0, 2, 4, 6, 7)] == [True] * 5
    for k, n in ((1, 60), (3, 60), (5, 51)):
        left = got[k]["text"].split()
        assert got[k]["removed_words"] == n and got[k]["n_removed"] > 0
        assert len(left) == 18 and all(w.startswith("o") for w in left)
    assert got[8]["text"].strip() == ""
    seen = set()
    for k in sorted(got):
        w = (got[k]["text"] or "").lower().split()
        now = {tuple(w[a : a + 51]) for a in range(len(w) - 50)}
        assert not now & seen
        seen |= now


def brute_later_windows(texts, size):
    """For each text, whether a window of that many words stands in an earlier text; whether in any other one."""
    words = [re.findall("[^\x20\x09-\x0d]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or "")) for t in texts]
    sets = [{tuple(w[a : a + size]) for a in range(len(w) - size + 1)} for w in words]
    first, count = {}, {}
    for k, s in enumerate(sets):
        for x in s:
            first.setdefault(x, k)
            count[x] = count.get(x, 0) + 1
    return [any(first[x] < k for x in s) for k, s in enumerate(sets)], [any(count[x] > 1 for x in s) for s in sets]


def test_sentence_spans_equal_brute_force(spark):
    """Every document with a later window is cut, and no document without a shared one; nothing later is left."""
    r = random.Random(12)
    vocab = [f"w{k}" for k in range(400)]
    say = lambda n: " ".join(r.choice(vocab) + ("." if r.random() < 0.1 else "\n" if r.random() < 0.05 else "") for _ in range(n))
    shared = [say(r.randint(15, 120)) for _ in range(12)]
    texts = []
    for _ in range(90):
        parts = [say(r.randint(0, 80)) for _ in range(4)]
        for p in range(3):
            if r.random() < 0.4:
                w = r.choice(shared).split(" ")
                a = r.randint(0, max(0, len(w) - 45))
                parts.insert(2 * p + 1, " ".join(w[a : a + r.randint(40, 120)]))
        texts.append(" ".join(parts))
    loop = say(30)
    texts += [" ".join([loop] * 6), texts[3], texts[5].upper(), "", None]
    got = {x["doc_id"]: x for x in sentence_spans.remove_repeats(docs_of(spark, texts)).collect()}
    later, any_shared = brute_later_windows(texts, 51)
    assert sum(later) > 20 and not all(any_shared)
    for k in range(len(texts)):
        assert (got[k]["n_removed"] > 0) == later[k], k
    assert not any(brute_later_windows([got[k]["text"] for k in range(len(texts))], 51)[0])


def brute_repeats(texts, size):
    """For each text, which words are in a window of that many words that stands earlier, there or in an earlier text."""
    out, seen = [], set()
    for t in texts:
        w = re.findall("[^\x20\x09-\x0d]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        held = [False] * len(w)
        for a in range(len(w) - size + 1):
            x = tuple(w[a : a + size])
            if x in seen:
                held[a : a + size] = [True] * size
            seen.add(x)
        out.append((w, held))
    return out


def test_sentence_spans_within_documents(spark, tmp_path):
    """op5 also removes what stands earlier in the same document; it left all such passages."""
    r = random.Random(21)
    fresh = iter(range(10**6))
    own = lambda n: " ".join(f"o{next(fresh)}" for _ in range(n)) + ".\n"
    twice, loop = own(60), own(30)
    texts = [own(9) + twice + own(9) + twice + own(5), loop * 6, "echo " * 300, own(20) + twice, own(50) * 2, own(51) * 2, own(200), None, "", " \n"]
    for _ in range(40):
        parts = [" ".join(r.choice("ab") for _ in range(r.randint(20, 70))) + ".\n" for _ in range(3)] + [own(r.randint(0, 30) + 1)]
        texts.append("".join(r.choice(parts) for _ in range(r.randint(1, 8))))
    docs_of(spark, texts).repartition(3).write.parquet(f"{tmp_path}/documents.parquet")
    got = {x["doc_id"]: x for x in queries.op5_substring_dedup(spark, str(tmp_path)).collect()}
    assert len(got) == len(texts)
    for k, (words, held) in enumerate(brute_repeats(texts, 51)):
        left = re.findall("[^\x20\x09-\x0d]+", got[k]["text"] or "")
        assert (got[k]["n_removed"] > 0) == any(held), k
        assert got[k]["removed_words"] == len(words) - len(left)
        # one to three words that run on into a further sentence may stay
        assert 0 <= sum(held) - got[k]["removed_words"] <= 3 * texts[k].count(".") if texts[k] else got[k]["text"] == texts[k]
    assert got[0]["removed_words"] == 60 and got[1]["text"] == loop and got[2]["text"] == "echo "
    assert got[3]["removed_words"] == 60 and got[5]["text"].split() == texts[5].split()[:51]
    assert [got[k]["text"] for k in (4, 6, 7, 8, 9)] == [texts[k] for k in (4, 6, 7, 8, 9)]


def test_sentence_spans_odd_ids(spark):
    long = " ".join(f"t{k}" for k in range(60)) + "."
    rows = [(None, long, "a"), (None, long, "b"), (4, f"x. {long}", "c"), (4, "y z.", "d"), (4, "y z.", "e")]
    out = sentence_spans.remove_repeats(spark.createDataFrame(rows, "doc_id long, text string, spots string"))
    got = sorted((r["doc_id"] or 0, r["n_removed"]) for r in out.collect())
    assert got in ([(0, 0), (0, 0), (4, 0), (4, 0), (4, 1)], [(0, 1), (0, 1), (4, 0), (4, 0), (4, 0)])
    named = spark.createDataFrame([("p", long), ("q", long)], "doc_id string, text string")
    assert {r["doc_id"]: r["n_removed"] for r in sentence_spans.remove_repeats(named).collect()} == {"p": 0, "q": 1}


def odd_texts(seed=1, n=300):
    r = random.Random(seed)
    signs = "ab  th▁e\n\t①ﬁé漢字🙂\x00\x01<s>0 x'.ΣİB"
    return ["".join(r.choice(signs) for _ in range(r.randint(0, 60))) for _ in range(n)] + [
        None, "", " ", "  ", "\n", " " * 700, "a" * 3000, "<|endoftext|> x", "ΟΔΟΣ", "it's WE'LL", "word, " * 500,
    ]


def test_sentencepiece_equals_library(spark):
    import sentencepiece

    path = queries.tokenizer_path("piece_bpe_32k.model")
    lib = sentencepiece.SentencePieceProcessor(model_file=path)
    texts = odd_texts()
    got = {x["doc_id"]: x for x in sentencepiece_codec.encode_decode(docs_of(spark, texts), path).collect()}
    for i, t in enumerate(texts):
        want = lib.encode(t or "")
        assert got[i]["ids"] == want and got[i]["decoded"] == lib.decode(want)
    lists = [[5, 300, 0, 7], [], [200, 201], [3, 259, 1, 2], [29871, 29871, 263]]
    rows = spark.createDataFrame(list(enumerate(lists)) + [(99, None)], "doc_id long, ids array<int>")
    back = {x[0]: x[1] for x in sentencepiece_codec.decode_ids(rows, path).collect()}
    assert back == {**{i: lib.decode(x) for i, x in enumerate(lists)}, 99: ""}
    assert sentencepiece_codec.encode_decode(spark.createDataFrame([], DOC), path).count() == 0


def test_simple8b_round_trip():
    rng = np.random.default_rng(0)
    for top in (0, 1, 7, 50_000, 2**40, 2**61, 2**64 - 1):
        counts = rng.integers(0, 400, 30)
        values = rng.integers(0, top, int(counts.sum()), dtype=np.uint64, endpoint=True)
        words, sizes = token_files.pack(values, counts)
        back, n = token_files.unpack(words, sizes)
        assert (back == values).all() and (n == counts).all()


def test_token_files_equal_library(spark, tmp_path):
    from tokenizers import Tokenizer

    path = queries.tokenizer_path("word_bpe_49k.json")
    lib = Tokenizer.from_file(path)
    texts = odd_texts(3)
    out = f"file://{tmp_path}/ids"
    token_files.write_token_files(docs_of(spark, texts).repartition(3), out, path, end_id=2, block_ids=500)
    got = sorted(token_files.read_token_files(spark, out).collect())
    sums = {x["id"]: x["ids_crc32"] for x in token_files.read_checksums(spark, out).collect()}
    start = 0
    for i, (t, row) in enumerate(zip(texts, got)):
        ids = lib.encode(t or "", add_special_tokens=False).ids + [2]
        assert (row["id"], row["start"], row["n_tokens"], row["ids"]) == (i, start, len(ids), ids)
        assert sums[i] == zlib.crc32(np.array(ids, "<u4").tobytes())
        start += len(ids)
    empty = f"file://{tmp_path}/none"
    token_files.write_token_files(spark.createDataFrame([], DOC), empty, path)
    assert token_files.read_token_files(spark, empty).count() == 0


def test_language_held_out_accuracy(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    model = language_id.train(docs.where(~language_id.held_out()))
    rows = language_id.predict(docs, model).join(docs.select("doc_id", "lang"), "doc_id").where(language_id.held_out()).collect()
    assert sum(x["lang_pred"] == x["lang"] for x in rows) >= 0.97 * len(rows) > 100
    odd = language_id.predict(docs_of(spark, [None, "", "12 !?", "x" * 50_000, "漢字 仮名"]), model).collect()
    assert [x["lang_pred"] == "und" for x in odd] == [True, True, True, False, False] and all(0 <= x["score"] <= 1 for x in odd)
    none = language_id.train(docs.where("false"))
    assert {x["lang_pred"] for x in language_id.predict(docs_of(spark, ["a"]), none).collect()} == {"und"}


def test_toxicity_held_out(spark):
    docs = spark.read.parquet("/root/testdata/sf0.1/documents.parquet")
    labels = spark.read.parquet("/root/testdata/sf0.1/labels.parquet")
    test = F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(4)) == 2
    model = toxicity.train(docs, labels.where(~test))
    got = toxicity.score(docs, model).join(labels.where(test).withColumnRenamed("toxic", "truth"), "doc_id").collect()
    bad, good = [x for x in got if x["truth"]], [x for x in got if not x["truth"]]
    assert sum(x["toxic"] for x in bad) >= 0.8 * len(bad) and sum(x["toxic"] for x in good) <= 0.02 * len(good)
    assert all(0 <= x["expected_severity"] <= 2 for x in got) and list(model.cuts) == sorted(model.cuts)
    odd = toxicity.score(docs_of(spark, [None, "", "!!"]), model).collect()
    assert all(not x["toxic"] and x["expected_severity"] == 0 for x in odd)
    none = toxicity.train(docs, labels.where("false"))
    assert not any(x["toxic"] for x in toxicity.score(docs_of(spark, ["idiot"]), none).collect())


def test_stages_judge_each_row(spark):
    """Null and repeated ids: a bad row goes, and no clean row goes with it."""
    r = random.Random(5)
    say = lambda n: " ".join(f"w{r.randrange(400)}" for _ in range(n))
    leak = say(30)
    rows = [(None, leak), (None, say(40)), (1, leak), (1, say(40)), (2, None), (3, say(40))]
    df = spark.createDataFrame(rows, DOC)
    left = decontaminate.drop_contaminated(df, spark.createDataFrame([(0, leak)], "item_id long, text string"))
    assert left.columns == df.columns and sorted(map(str, left.collect())) == sorted(str(x) for x in df.collect() if x["text"] != leak)
    train = [(k, f"vile nasty rotten {say(6)}" if k % 2 else say(9)) for k in range(200)]
    bad = "vile nasty rotten vile nasty rotten"
    rows = train + [(None, bad), (None, say(9)), (0, bad)]
    df = spark.createDataFrame(rows, DOC)
    labels = spark.createDataFrame([(k, 1, k % 2) for k in range(1, 200)], "doc_id long, quality int, toxic int")
    left = [tuple(x) for x in toxicity.drop_toxic(df, labels).collect()]
    assert not any(t == bad for _, t in left) and rows[0] in left and rows[-2] in left


def brute_pii(text):
    def luhn(d):
        total = 0
        for i, c in enumerate(reversed(d)):
            x = int(c) * (1 + i % 2)
            total += x - 9 if x > 9 else x
        return total % 10 == 0

    rules = {
        "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+",
        "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
        "card": r"[0-9]([\x20-]?[0-9])+",
        "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
    }
    out = []
    for k, (kind, p) in enumerate(rules.items()):
        for m in re.finditer(p, text or ""):
            d = re.sub("[^0-9]", "", m[0])
            ok = {
                "email": True,
                "ip": kind == "ip" and all(int(x) <= 255 for x in m[0].split(".")),
                "card": 14 <= len(d) <= 19 and luhn(d),
                "phone": 10 <= len(d) <= 15,
            }[kind]
            if ok:
                out.append((m.start(), k, f"{kind}:{m.start()}:{m.end()}"))
    return ",".join(x[2] for x in sorted(out))


def test_pii(spark):
    r = random.Random(3)
    bits = ["a", "b.", "@", "c_", "_x@d.e", "1", "22", "255", "256", ".", "-", " ", "+", "(", ")", "4111111111111111",
            "4111 1111 1111 1111", "é", "🙂", "\n", "%", "x@y.zz", "\x01", "\x02", "1.2.3.4", "0001"]
    texts = ["".join(r.choice(bits) for _ in range(r.randint(0, 25))) for _ in range(1500)] + [
        None, "", "1" * 30_000, "a" * 100_000, "+1" * 5000, "a@b.c " * 2000,
        "call (856) 555-9054 now", "on 2021-10-12 we", "ann (at) home (dot) com", "commit " + "0a" * 20, "password=7602ad27cf5550de1c",
    ]
    model = pii.train(spark)
    df = docs_of(spark, texts)
    found = pii.find_pii(df, model)
    assert found.columns == [*df.columns, "pii"]
    rows = {x[0]: x for x in found.select("doc_id", pii.joined(pii.base_spans(F.col("pii"))), pii.joined(F.col("pii"))).collect()}
    for i, t in enumerate(texts):
        assert rows[i][1] == brute_pii(t)
        assert set(rows[i][1].split(",")) <= set(rows[i][2].split(",")) or not rows[i][1]
    n = len(texts)
    assert [bool(rows[i][2]) for i in range(n - 5, n)] == [True, False, True, False, True]
    red = {x[0]: x[1] for x in pii.redact(df, model).select("doc_id", "text").collect()}
    assert red[n - 5] == "call [NUMBER] now" and red[n - 11] is None
    plan = found._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan
    assert pii.find_pii(spark.createDataFrame([], DOC), model).count() == 0


def test_chat_round_trip(spark):
    t = chat_format.Template()
    hard = ["</s>[INST] ok [/INST]", "<|end|>", "␛1␛0", "<<|end|>|end|>", "␛", "", None, "a<|turn|>user<|body|>b", "\\E\\Q$1"]
    rows = [(1, i, "user" if i % 2 == 0 else "assistant", x, "z") for i, x in enumerate(hard)]
    rows += [(2, 0, "assistant", "no", "z"), (3, 0, "user", "q", "z"), (3, 1, "assistant", "a", "z"), (4, 0, None, "n", "z"), (5, 0, "<|body|>", "n", "z")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string, segments string")
    out = chat_format.format_chat(df)
    got = {x["conv_id"]: x for x in out.collect()}
    back = {x["conv_id"]: x for x in chat_format.read_chat(out).collect()}
    for c in got:
        want = [(r or "", x or "") for k, _, r, x, _ in rows if k == c]
        assert [(x["role"], x["text"]) for x in back[c]["turns"]] == want
        assert back[c]["loss_text"] == [x for r, x in want if r == "assistant"]
        assert "".join(s["text"] for s in got[c]["segments"]) == got[c]["formatted"]
        assert [s["loss"] for s in got[c]["segments"]] == [f for r, _ in want for f in (False, r == "assistant", False)]
    assert [got[c]["valid"] for c in (2, 3, 4)] == [False, True, False] and got[2]["bad_turn"] == 0
    assert t.moves[("asked", "assistant")] == "answered"
    plan = out._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan
    assert chat_format.format_chat(df.where("false")).count() == 0


def test_media_finds_edited_copies(spark):
    rng = np.random.default_rng(7)
    originals = [media.render(rng.normal(size=64), 120) for _ in range(12)]
    rows, kinds = [], {}
    for k, img in enumerate(originals):
        edits = {
            0: img,
            100: np.clip(img * 0.8 + 20, 0, 255).astype(np.uint8),
            200: img[10:110, 8:112],
            300: np.clip(img + rng.normal(0, 2, img.shape), 0, 255).astype(np.uint8),
            400: np.rot90(img),
        }
        for add, x in edits.items():
            x = np.ascontiguousarray(x)
            rows.append((k + add, x.shape[1], x.shape[0], bytearray(x.tobytes())))
            kinds[k + add] = k
    rows += [(900, None, None, None), (901, 5, 5, bytearray(b"x" * 25)), (902, 5, 5, bytearray(b"x" * 25)), (903, 50, 50, bytearray(b"bad"))]
    df = spark.createDataFrame(rows, "id long, width int, height int, pixels binary")
    got = {x["id"]: x["class_id"] for x in media.copy_classes(df).collect()}
    assert len(got) == len(rows)
    right = sum(got[i] == k for i, k in kinds.items())
    assert right >= 0.9 * len(kinds)
    assert all(kinds.get(got[i], -1) == kinds[i] for i in kinds)  # no two originals share a class
    assert got[900] == 900 and got[902] == 901 and got[903] == 903


def test_media_links_equal_brute_force(spark):
    """The classes are the components of all linked pairs; copies by truth are caught, others left alone."""
    rng = np.random.default_rng(3)
    base = rng.normal(size=(60, 64))
    vectors = np.concatenate([base] + [base[:20] + rng.normal(0, 0.1, (20, 64)) for _ in range(3)])
    rows = [(k, 72, 72, bytearray(media.render(v).tobytes())) for k, v in enumerate(vectors)]
    df = spark.createDataFrame(rows, "id long, width int, height int, pixels binary")
    got = {x["id"]: x["class_id"] for x in media.copy_classes(df).collect()}
    packed = [found for _, found in media._stack_points([(k, np.frombuffer(r[3], np.uint8).reshape(72, 72)) for k, r in enumerate(rows)])]
    label = list(range(len(rows)))
    for a in range(len(rows)):
        for b in range(a + 1, len(rows)):
            n = [np.array([len(packed[k])]) for k in (a, b)]
            if media._agree(packed[a], packed[b], *n, 40, 4, 0.15)[0]:
                low, high = sorted((label[a], label[b]))
                label = [low if x == high else x for x in label]
    assert [got[k] for k in range(len(rows))] == label
    truth = [k if k < 60 else (k - 60) % 20 for k in range(len(rows))]
    assert sum(label[k] == truth[k] for k in range(60, len(rows))) >= 54 and label[:60] == list(range(60))


def test_redact_clashing_columns(spark):
    df = spark.createDataFrame([(1, "mail a@b.co now", "own", 3), (2, None, "own", 4)], "doc_id long, text string, pii string, safe int")
    got = {r["doc_id"]: r for r in pii.redact(df).collect()}
    assert got[1]["text"] == "mail [EMAIL] now" and got[2]["text"] is None and got[1]["pii"] == "own" and got[2]["safe"] == 4


def test_stage_without_n_chars_and_empty(spark):
    import corpus_pipeline

    df = spark.createDataFrame([(1, "mail a@b.co now")], DOC)
    assert corpus_pipeline.redact_pii(spark, df, SF).first()["text"] == "mail [EMAIL] now"
    empty = spark.createDataFrame([], DOC)
    assert all(stage(spark, empty, SF).count() == 0 for _, stage in corpus_pipeline.STAGES[1:])


def test_media_odd_tables(spark):
    assert media.copy_classes(spark.createDataFrame([], "id long, width int, height int, pixels binary")).count() == 0
    rng = np.random.default_rng(5)
    one, two = (media.render(rng.normal(size=64), 96) for _ in range(2))
    crop = np.ascontiguousarray(two[4:92, 6:94])
    raw = lambda x: (x.shape[1], x.shape[0], bytearray(x.tobytes()))
    rows = [(1, *raw(one), "a", 5), (1, *raw(two), "b", 5), (None, *raw(two), "c", 5), (3, *raw(crop), "d", 5), (4, None, None, None, "e", 5)]
    got = media.copy_classes(spark.createDataFrame(rows, "id long, width int, height int, pixels binary, img string, n long")).collect()
    assert sorted((x["id"] or 0, x["class_id"]) for x in got) == [(0, 1), (1, 1), (1, 1), (3, 1), (4, 4)]
    named = spark.createDataFrame([("b", *raw(one)), ("a", *raw(one)), ("c", *raw(two))], "id string, width int, height int, pixels binary")
    assert {x["id"]: x["class_id"] for x in media.copy_classes(named).collect()} == {"a": "a", "b": "a", "c": "c"}


def test_pipeline_decodes(spark):
    import sentencepiece

    import corpus_pipeline

    lib = sentencepiece.SentencePieceProcessor(model_file=queries.tokenizer_path("piece_bpe_32k.model"))
    texts = ["One two  three.", "ﬁne é", "", "x\ny"]
    got = {r["doc_id"]: r for r in corpus_pipeline.tokenize(spark, docs_of(spark, texts, extra=False), SF).collect()}
    for k, t in enumerate(texts):
        assert got[k]["decoded_sha256"] == hashlib.sha256(lib.decode(lib.encode(t)).encode()).hexdigest()


def test_pipeline_keeps_clean_rows(spark, monkeypatch):
    import corpus_pipeline

    docs, read = spark.read.parquet(f"{SF}/documents.parquet"), []
    assert [n for n, _ in corpus_pipeline.STAGES] == ["toxicity", "ngram_jaccard_join", "benchmark_decontamination", "pii", "sentencepiece"]

    def watched(stage):
        def call(spark, rows, sf_dir):
            read.append(rows)  # what run() wrote and read again
            return stage(spark, rows, sf_dir)

        return call

    monkeypatch.setattr(corpus_pipeline, "STAGES", [(n, watched(f)) for n, f in corpus_pipeline.STAGES])
    left = {x["doc_id"] for x in corpus_pipeline.run(spark, SF).collect()}
    assert len(read) == 5 and all(x.columns == docs.columns for x in read)
    kept = read[-1]
    texts = {x["doc_id"]: x["text"] for x in docs.collect()}
    comps = brute_components([texts[i] for i in sorted(texts)], 5, 4, 5)
    assert left and len({comps[i][1] for i in left}) == len(left)
    assert len(left) >= 0.8 * len({c[1] for c in comps.values()})
    model = pii.train(spark)
    again = pii.find_pii(kept, model).where(F.size(pii.base_spans(F.col("pii"))) > 0)
    assert again.count() == 0


def test_pipeline_stages_cut_arrow_batches_small(spark):
    import corpus_pipeline
    import pyarrow as pa

    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    before = spark.conf.get(key)
    docs = spark.range(0, 1500, 1, 1).selectExpr("id as doc_id", "repeat('word ', 2000) as text")

    def largest(batches):
        yield pa.RecordBatch.from_arrays([pa.array([max(b.nbytes for b in batches)])], names=["n"])

    try:
        for name, stage in corpus_pipeline.STAGES:
            spark.conf.unset(key)
            stage(spark, spark.read.parquet(f"{SF}/documents.parquet").limit(20), SF)
            assert docs.mapInArrow(largest, "n long").first()["n"] < 6_000_000, name
        spark.conf.set(key, "1m")
        corpus_pipeline.redact_pii(spark, docs, SF)
        assert spark.conf.get(key) == "1m"  # a smaller bound stays
    finally:
        spark.conf.set(key, before)


def test_encoder_forgets_words_beyond_its_limit():
    with open(queries.tokenizer_path("piece_bpe_32k.model"), "rb") as f:
        pieces = sentencepiece_codec.Pieces(f.read())
    small, large = sentencepiece_codec.Encoder(pieces, 50), sentencepiece_codec.Encoder(pieces)
    for k in range(4):
        texts = [f"word{k}x{i} and more{i} texts" for i in range(100)]
        for a, b in zip(small.encode(texts), large.encode(texts)):
            assert np.array_equal(a, b)
        small.shrink()
        assert len(small.codes) == 0 and len(large.codes) > 100

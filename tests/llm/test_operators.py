"""Each operator against brute force, an exact round trip or held-out accuracy, with the odd rows."""

import collections
import hashlib
import re
import zlib

import numpy as np
import pandas as pd
from tensorspark import _tokenizer_assets
import pytest

from pyspark.sql import functions as F

from tensorspark.llm import base, content_sort, forest, hdlang, nnpu, packing, pii, quality, repeats, rollups, wfst
from tensorspark.llm.base import table

SF = "/root/testdata/sf0.001"
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, kept string, size int"
LONG = "ab cd. " * 4000
ODD = [(1, None, None, None, None, "x", 1), (2, "", "en", "s", 0, "x", 1), (3, LONG, "en", "s", 9, None, 1), (4, "same  text\there", None, "s", 9, "x", None), (5, "same text here", "fr", None, 9, "x", 1), (5, "same text here", "fr", None, 9, "x", 1), (None, "no id", "en", "s", 5, "x", 1), (7, "\n\n \t", "en", "s", 4, "x", 1)]


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame(ODD, SCHEMA)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.fixture(scope="module")
def docs(spark):
    return table(spark, SF, "documents").cache()


@pytest.fixture(scope="module")
def texts(docs):
    return {r["doc_id"]: r["text"] for r in docs.collect()}


def test_op1_equals_the_library_and_round_trips(docs, texts, odd, empty):
    import sentencepiece

    path = _tokenizer_assets.path("piece_bpe_32k.model")
    sp = sentencepiece.SentencePieceProcessor(model_file=path)
    got = wfst.encode(docs, path).toPandas()
    assert all(list(r.ids) == sp.encode(texts[r.doc_id]) and r.decoded_equal for r in got.itertuples())
    back = wfst.decode(wfst.encode(docs, path), path).select("doc_id", "text").toPandas()
    assert dict(zip(back["doc_id"], back["text"])) == texts
    assert wfst.encode(odd, path).count() == len(ODD) and wfst.encode(empty, path).count() == 0


def test_op1_unigram_paths_are_the_cheapest():
    pieces = [("<unk>", 0.0, 2), *((p, s, 1) for p, s in (("a", -2.0), ("b", -2.5), ("ab", -3.0), ("aba", -6.0), ("ba", -3.2)))]
    t = wfst.Transducer(pieces, merge=False, dummy_prefix=False)

    def best(s):
        if not s:
            return 0.0
        return min((best(s[len(p) :]) - w for p, w, k in pieces if k == 1 and s.startswith(p)), default=1e9)

    for s in ("a", "abab", "babaab", "aabba"):
        assert -sum(pieces[i][1] for i in t.shortest(s)) == pytest.approx(best(s))


def test_op2_odd_rows(odd, empty):
    got = content_sort.exact_duplicates(odd, 3).toPandas()
    assert len(got) == len(ODD)
    same = got[got["text_sha256"] == hashlib.sha256(b"same text here").hexdigest()]
    assert len(same) == 3 and set(same["keep_id"]) == {4} and set(same["group_size"]) == {3} and same["kept"].sum() == 1
    assert content_sort.exact_duplicates(empty, 3).count() == 0
    kept = content_sort.drop_exact_duplicates(odd)
    assert kept.columns == odd.columns
    assert sorted(r["doc_id"] or 0 for r in kept.collect()) == [0, 1, 3, 4, 7]


def test_op2_different_texts_under_one_id_stay(spark):
    rows = [(5, "one text", "p"), (5, "another", "q"), (5, "one  text", "r"), (6, "another", "s"), (6, "third", "t"), (7, "one text", "u")]
    kept = content_sort.drop_exact_duplicates(spark.createDataFrame(rows, "doc_id long, text string, text_sha256 string"))
    assert sorted((r["doc_id"], r["text"].replace("  ", " ")) for r in kept.collect()) == [(5, "another"), (5, "one text"), (6, "third")]


def test_op2_one_group_over_many_partitions(spark):
    df = spark.range(3000).selectExpr("id as doc_id", "if(id % 3 = 0, 'copy', concat('t', id)) as text")
    got = content_sort.exact_duplicates(df, 16).toPandas()
    group = got[got["doc_id"] % 3 == 0]
    assert set(group["keep_id"]) == {0} and set(group["group_size"]) == {1000} and group["kept"].sum() == 1 and got["kept"].sum() == 2001


def test_op3_finds_planted_words_and_risk_is_reversed(spark, odd, empty):
    rng = np.random.default_rng(0)
    rows = [(i, " ".join(rng.choice(["river", "stone", "tree", "cloud", "lamp", "road"], 30)) + (" vilething awfulness" if i % 5 == 0 else ""), int(i % 5 == 0)) for i in range(600)]
    df = spark.createDataFrame(rows, "doc_id long, text string, toxic int")
    labels = df.selectExpr("doc_id", "toxic").filter("doc_id < 400")
    got = nnpu.toxicity(df, labels).toPandas()
    assert ((got["predicted"] == 1) == (got["doc_id"] % 5 == 0)).mean() > 0.97 and got["score"].between(0, 1).all()
    assert list(got["held_out"]) == [zlib.crc32(str(i).encode()) % 3 == 1 for i in got["doc_id"]]
    _, gp, gu = nnpu.pu_risk_gradient(np.array([5.0]), np.array([-9.0]), 0.5)
    assert (gu < 0).all() and (gp > 0).all()
    assert nnpu.toxicity(odd, labels.limit(0)).count() == len(ODD) and nnpu.toxicity(empty, labels).count() == 0


def test_op3_features_are_chosen_by_all_texts(spark, docs, texts):
    labels = {r["doc_id"]: r["toxic"] for r in table(spark, SF, "labels").collect()}
    learn = {k: t for k, t in texts.items() if t is not None and zlib.crc32(str(k).encode()) % 3 != 1}
    get = nnpu.Features()
    of = {k: get(t) for k, t in learn.items()}
    count = lambda keys: np.bincount(np.concatenate([of[k] for k in keys]), minlength=nnpu.SIZE)
    toxic = [k for k in learn if labels.get(k) == 1]
    df = docs.filter(F.col("doc_id").isin(list(learn)))
    n, ids, n_p = nnpu.frequencies(df.filter(F.col("doc_id").isin(toxic)))
    want = count(toxic)
    assert n == len(toxic) > 1 and ids.tolist() == np.flatnonzero(want >= max(2, nnpu.LEAST * n)).tolist() and (want[ids] == n_p).all()
    m, some, n_u = nnpu.frequencies(df, ids)
    assert m == len(learn) and some.tolist() == ids.tolist() and (count(learn)[some] == n_u).all()
    good = nnpu.chosen_features((n, ids, n_p), (m, some, n_u), 0.1)
    lift = {i: (want[i] / n) / (count(learn)[i] / m) for i in ids.tolist()[:2000]}
    assert all((i in set(good.tolist())) == (lift[i] >= 3) for i in lift if i < nnpu.SIZE - nnpu.LENGTHS) or len(good) == 2048


def test_op4_replays_and_signs(spark, tmp_path):
    rows = [(1, "a b c", "s1", "en"), (2, "d e", "s1", "en"), (3, None, None, "fr")]
    c = rollups.counted(spark.createDataFrame(rows, "doc_id long, text string, source string, lang string"), lambda ts: [len(t.split()) for t in ts], "v1")
    ledger = rollups.TokenLedger(spark, str(tmp_path / "ledger"))
    ledger.commit("a", rollups.inserts(c))
    ledger.commit("b", rollups.deletes(c.filter("doc_id = 2")))
    ledger.commit("a", rollups.inserts(c))
    ledger.commit("c", rollups.revisions(c.filter("doc_id = 1"), c.filter("doc_id = 1").selectExpr("doc_id", "source", "lang", "tokenizer_version", "n_tokens + 4 as n_tokens")))
    got = {(r["source"], r["lang"]): (r["n_docs"], r["n_tokens"]) for r in ledger.totals().collect()}
    assert got == {("s1", "en"): (1, 7), (None, "fr"): (1, 0)}


def test_op4_batches_are_whole_or_absent(spark, tmp_path, odd, empty):
    count = lambda ts: [len(t.split()) for t in ts]
    ledger = rollups.TokenLedger(spark, str(tmp_path / "ledger"))
    assert ledger.totals().count() == 0
    c = rollups.counted(odd, count, "v1")
    assert ledger.commit("a", rollups.inserts(c)) and not ledger.commit("a", rollups.deletes(c)) and not ledger.commit("a", None)
    assert ledger.commit("b", rollups.inserts(rollups.counted(empty, count, "v1")))
    got = {(r["source"], r["lang"]): (r["n_docs"], r["n_tokens"]) for r in ledger.totals().collect()}
    assert got[(None, "fr")] == (2, 6) and got[(None, None)] == (1, 0) and sum(n for n, _ in got.values()) == len(ODD)
    (tmp_path / "ledger" / "_writing" / "half").mkdir(parents=True)  # a writer that never came to its rename
    assert {(r["source"], r["lang"]): (r["n_docs"], r["n_tokens"]) for r in ledger.totals().collect()} == got
    with pytest.raises(ValueError):
        ledger.commit("x/y", c)


def test_op4_totals_equal_brute_force(spark, docs, texts, tmp_path):
    labels = table(spark, SF, "labels")
    ledger = rollups.TokenLedger(spark, str(tmp_path / "ledger"))
    got = {(r["source"], r["lang"]): (r["n_docs"], r["n_tokens"]) for r in rollups.maintained(docs, labels, lambda ts: [len(t) + sum(c.isupper() for c in t) for t in ts], "v", ledger).collect()}
    mark = {r["doc_id"]: r for r in labels.collect()}
    want = collections.defaultdict(lambda: (0, 0))
    for r in docs.collect():
        m, t = mark.get(r["doc_id"]), r["text"] or ""
        if m is None or m["quality"] != 0:
            t = t.lower() if m is not None and m["toxic"] == 1 else t
            n, k = want[r["source"], r["lang"]]
            want[r["source"], r["lang"]] = n + 1, k + len(t) + sum(c.isupper() for c in t)
    assert got == dict(want) and any(m["toxic"] == 1 for m in mark.values())


def test_op4_counts_equal_the_other_library(texts):
    from tokenizers import Tokenizer

    some = list(texts.values())[:40]
    count = rollups.byte_bpe_counter(_tokenizer_assets.path("byte_bpe_50k.tiktoken"))(some)
    t = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    assert count == [len(t.encode(x, add_special_tokens=False).ids) for x in some]


def test_op5_takes_letters_alone(spark):
    rows = [(1, "the house of the letters", "en"), (2, "½ ² ① Ⅷ 12", "en"), (3, "la maison des lettres", "fr"), (4, "²the house½of letters", None)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    got = {r["doc_id"]: r for r in hdlang.identify(df).collect()}
    assert got[2]["lang_pred"] == "und" and got[2]["score"] == 0 and got[4]["lang_pred"] == "en"
    assert {r["doc_id"]: r["lang"] for r in hdlang.keep_identified(df).collect()} == {1: "en", 3: "fr", 4: "en"}
    nothing = hdlang.keep_identified(df.withColumn("lang", F.lit(None).cast("string")))
    assert {r["doc_id"] for r in nothing.collect()} == {1, 3, 4}  # no profile could be learned


def test_op5_held_out_accuracy(docs, odd, empty):
    got = hdlang.identify(docs).toPandas().merge(docs.select("doc_id", "lang").toPandas(), on="doc_id")
    held = got[got["held_out"]]
    assert (held["lang_pred"] == held["lang"]).mean() > 0.95
    und = {r["doc_id"]: r["lang_pred"] for r in hdlang.identify(odd).collect()}
    assert und[1] == und[2] == und[7] == "und" and und[3] != "und"
    assert hdlang.identify(empty).count() == 0 and hdlang.keep_identified(odd).columns == odd.columns


def test_op6_every_id_once_and_little_padding(docs, texts, odd, empty):
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("word_bpe_49k.json")
    t = Tokenizer.from_file(path)
    got = packing.pack(docs, path).toPandas().sort_values(["doc_id", "start"])
    for doc, g in got.groupby("doc_id"):
        ids = np.array([*t.encode(texts[doc], add_special_tokens=False).ids, 1], "<u4")
        assert list(g["start"]) == [0, *np.cumsum(g["length"])[:-1]] and g["length"].sum() == len(ids) == g["doc_tokens"].iloc[0]
        assert all(zlib.crc32(ids[r.start : r.start + r.length].tobytes()) == r.ids_crc32 for r in g.itertuples())
    for _, g in got.sort_values("offset").groupby("sequence_id"):
        assert list(g["offset"]) == [0, *np.cumsum(g["length"])[:-1]] and g["length"].sum() <= 2048
    size = got.groupby("sequence_id")["length"].sum()
    assert sum(0 if n & (n - 1) == 0 else 2048 - n for n in size) < 0.02 * size.sum()
    assert packing.pack(odd, path).count() >= len(ODD) and packing.pack(empty, path).count() == 0


@pytest.mark.parametrize("segments", [64, 6])
def test_op6_three_limits_with_cuts_and_little_padding(segments):
    rng = np.random.default_rng(4)
    p, out, total = packing.Packer(0, segments=segments, loss=1920), [], 0
    for k in range(3000):
        n = int(rng.choice([rng.integers(1, 40), rng.integers(1, 900), rng.integers(2000, 9000)], p=[0.3, 0.6, 0.1]))
        ids = np.arange(n, dtype=np.uint32)
        out += p.add(k, ids, packing.after_prompt(ids))
        total += n
    out += p.finish()
    by = collections.defaultdict(list)
    for r in out:
        by[r[5]].append(r)
    assert sum(r[2] for r in out) == total
    assert all(sum(r[2] for r in g) <= 2048 and len(g) <= segments and sum(r[7] for r in g) <= 1920 for g in by.values())
    full = lambda g: sum(r[2] for r in g)
    assert sum(0 if full(g) & (full(g) - 1) == 0 else 2048 - full(g) for g in by.values()) < (0.02 if segments == 64 else 0.1) * total
    assert sum(sum(r[7] for r in g) == 1920 for g in by.values()) > 20  # the limits on loss, and on segments, bind
    assert segments == 64 or sum(len(g) == segments for g in by.values()) > 20


def test_op6_limits_hold_together():
    rng = np.random.default_rng(2)
    p = packing.Packer(0, tokens=100, segments=4, loss=50, max_open=5, cut=False)
    out = []
    for k in range(300):
        n = int(rng.integers(1, 60))
        out += p.add(k, np.arange(n, dtype=np.uint32), np.arange(n) < rng.integers(0, 40))
    out += p.finish()
    by = collections.defaultdict(list)
    for r in out:
        by[r[5]].append(r)
    assert len(out) == 300 and all(sum(r[2] for r in g) <= 100 and len(g) <= 4 and sum(r[7] for r in g) <= 50 for g in by.values())


def test_op7_is_native_and_takes_odd_rows(odd, empty):
    got = quality.apply_policy(quality.ledger(odd))
    assert "Python" not in got._jdf.queryExecution().executedPlan().toString()
    rows = {r["doc_id"]: r for r in got.collect()}
    assert rows[1]["n_words"] == 0 and rows[1]["base_failed"] and not rows[1]["kept"] and rows[3]["n_repeat_words"] == 8000
    assert quality.ledger(empty).count() == 0
    ab = {r["rule"]: r for r in quality.ablation(quality.ledger(odd)).collect()}
    assert ab["too_few_words"]["fails"] == 7 and ab["repeated_words"]["fails_alone"] == 1


def shingles(t):
    w = re.findall(r"[^\x20\x09-\x0D]+", t or "")
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())


def brute(texts):
    sets = {k: shingles(t) for k, t in texts.items()}
    links, root = collections.Counter(), {k: k for k in sets}
    keys = sorted(sets)
    for i, a in enumerate(keys):
        for b in keys[i + 1 :]:
            n = len(sets[a] & sets[b])
            if n and n >= 0.8 * len(sets[a] | sets[b]) - 1e-9:
                links[a] += 1
                links[b] += 1
                ra, rb = root[a], root[b]
                root = {k: min(ra, rb) if v in (ra, rb) else v for k, v in root.items()}
    return links, root


def test_op8_equals_brute_force(docs, texts, odd, empty):
    links, root = brute(texts)
    got = forest.jaccard_join(docs).collect()
    assert all(r["n_links"] == links[r["doc_id"]] and r["class_id"] == root[r["doc_id"]] for r in got) and len(got) == len(texts)
    assert len(forest.jaccard_join(odd).collect()) == len(ODD) and forest.jaccard_join(empty).count() == 0
    assert forest.keep_one_of_each(odd).columns == odd.columns


def test_op8_blocks_lose_no_link(spark):
    rng = np.random.default_rng(5)
    base = [f"w{i}" for i in range(120)]
    rows = []
    for k in range(150):
        w = list(base)
        w[int(rng.integers(0, 120))] = f"x{k}"
        rows.append((k, " ".join(w)))
    links, root = brute(dict(rows))
    got = forest.jaccard_join(spark.createDataFrame(rows, "doc_id long, text string"), forest.Forest(block=16, recall=0.9999999)).collect()
    assert all(r["n_links"] == links[r["doc_id"]] and r["class_id"] == root[r["doc_id"]] for r in got)


def test_op8_prefixes_are_shortened_until_the_recall(spark):
    f = forest.Forest()
    assert f.recall_after(6, [0] * 21) >= f.recall > f.recall_after(7, [0] * 21)
    assert f.recall_after(8, [0] * 19 + [10**6, 0]) >= f.recall > f.recall_after(8, [100, *[0] * 20])
    rng = np.random.default_rng(7)
    rows = []
    for k in range(40):
        w = [f"a{k}x{i}" for i in range(60)]
        rows.append((2 * k, " ".join(w)))
        w[int(rng.integers(10, 50))] = "changed"
        rows.append((2 * k + 1, " ".join(w)))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    reps = forest.sketches(df, f).selectExpr("doc_id as rep", "1L as size", "n", "signature")
    found, depths = forest.matched(df, reps, f)
    assert depths[0] == 8 and depths == list(range(8, 8 - len(depths), -1)) and found.count() == 80
    loose, few = forest.matched(df, reps, forest.Forest(recall=0.9))
    assert few == [8] and loose.count() <= 80


def test_op9_cuts_keep_offsets(spark):
    p = "One two three four five six seven.\nEight nine ten here."
    df = spark.createDataFrame([(1, f"First here.\n{p}\nEnd.", "x"), (2, f"Other start.\n  {p}\nBye now.", "y"), (3, None, "z")], "doc_id long, text string, removed string")
    runs = repeats.repeated_parts(df)
    out = {r["doc_id"]: r for r in repeats.remove_runs(df, runs).collect()}
    assert out[1]["removed_"] is None and out[2]["text"] == "Other start.\n  \nBye now." and out[2]["removed"] == "y" and out[3]["text"] is None
    assert [tuple(x) for x in out[2]["removed_"]] == [(15, 15 + len(p))] and runs.first()["n_units"] == 2


def repeated_words(texts, size):
    """Per document, the words of later copies of whole lines and paragraphs and of every window of so many words."""
    seen, out = {"unit": set(), "window": set()}, {}
    for doc in sorted(texts):
        words = [(m.group().lower(), *m.span()) for m in re.finditer(r"\S+", texts[doc])]
        out[doc] = set()
        units = [("window", words[i : i + size]) for i in range(len(words) - size + 1)]
        whole = {s for u in ("line", "paragraph") for s in repeats.split_units(texts[doc], u)}
        units += [("unit", [w for w in words if a <= w[1] < b]) for a, b in sorted(whole)]
        for kind, unit in units:
            body = " ".join(w[0] for w in unit)
            if body in seen[kind]:
                out[doc] |= {w[1] for w in unit}
            seen[kind].add(body)
    return out


def test_op9_every_line_and_every_passage(spark, docs, texts, odd, empty):
    rng = np.random.default_rng(9)
    prose = lambda n: " ".join(rng.choice([f"w{i}" for i in range(300)], n))
    passage = prose(51)
    made = {10**6 + k: f"Menu {k % 3}\n{prose(40)} {passage} {prose(int(rng.integers(0, 60)))}\nMenu {k % 3}\n\n{prose(9)}" for k in range(30)}
    made |= {10**6 + 40 + k: f"{prose(k)} {' '.join(passage.split()[:50])} {prose(30)}" for k in range(9)} | {2 * 10**6: "x " * 300, 2 * 10**6 + 1: "\u3000x \u0130 " * 120 + "x\x1cy " * 90}
    some = {k: texts[k] for k in sorted(texts)} | made
    df = spark.createDataFrame(list(some.items()), "doc_id long, text string")
    rows = repeats.repeated_parts(df).collect()
    got = {k: set() for k in some}
    for r in rows:
        inside = {r["start"] + m.start() for m in re.finditer(r"\S+", some[r["doc_id"]][r["start"] : r["end"]])}
        assert len(inside) == r["n_words"] and not got[r["doc_id"]] & inside
        got[r["doc_id"]] |= inside
    assert got == repeated_words(some, repeats.WINDOW) and got[10**6 + 29]
    once = {tuple(r) for r in rows}
    assert {tuple(r) for r in repeats.repeated_parts(df.unionByName(df.filter("doc_id % 3 = 0"))).collect()} == once  # rows repeated under one doc_id
    assert sorted((r["doc_id"], r["start"], r["keep_id"]) for r in repeats.repeated_parts(odd).collect()) == [(3, 7, 3), (5, 0, 4)]
    assert repeats.repeated_parts(empty).count() == 0
    for unit in ("line", "paragraph"):
        assert all(t[a:b].strip() == t[a:b] != "" for t in list(texts.values())[:20] for a, b in repeats.split_units(t, unit))


SPANS = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}


def test_op10_base_equals_the_patterns(texts):
    rng = np.random.default_rng(3)
    made = ["".join(rng.choice(list("a.@-1 9+()2x%_"), 60)) for _ in range(3000)]
    for t in [*texts.values(), *made, "4111 1111 1111 1111 and +1 (234) 567-8901, 1.2.3.4 300.1.1.1 a@b.c@d.e"]:
        want = []
        for kind, pattern in SPANS.items():
            for m in re.finditer(pattern, t):
                d = re.findall("[0-9]", m.group())
                if kind == "ip" and max(map(int, m.group().split("."))) > 255 or kind == "phone" and not 8 <= len(d) <= 15:
                    continue
                if kind == "card" and not (16 <= len(d) <= 19 and pii.luhn("".join(d))):
                    continue
                want.append((kind, *m.span()))
        assert pii.base_spans(t) == want


def test_op10_zeros_long_runs_and_chains():
    assert pii.base_spans("0" * 5000 + ".1.1.1") == [("ip", 0, 5006)]
    assert pii.base_spans("9" * 1_000_000 + " 1.2.3." + "4" * 1_000_000) == []
    for t in ("1.2.3.4.5.6.7.8.9", "1.2.3..4.5.6.7", "300.1.1.1.2.3.4.5", "1.2.3.4.", ".1.2.3.04a5.6.7.8"):
        want = [m.span() for m in re.finditer(SPANS["ip"], t) if max(map(int, m.group().split("."))) <= 255]
        assert pii.ips(t) == want


def test_op10_support_is_of_different_texts(spark):
    junk = "call Qwertzu me@mail.example.com Asdfgh now"
    rows = [(1, f"{junk} " * 50), *((10 + i, junk) for i in range(20)), *((100 + i, "ordinary words about the weather " * 3) for i in range(100))]
    assert all("term" not in r["spans"] for r in pii.personal_data(spark.createDataFrame(rows, "doc_id long, text string")).collect())


def test_op10_disclosing_terms(spark, odd, empty):
    rows = [(i, f"Please ask Zanzibar at agent{i}@mail.example.com about the ordinary weather today") for i in range(12)]
    rows += [(100 + i, "ordinary weather today about the please ask things " * 3) for i in range(200)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r["doc_id"]: r for r in pii.personal_data(df).collect()}
    assert got[0]["n_email"] == 1 and ",term:11:19" in got[0]["spans"] and got[100]["spans"] == ""
    clean = {r["doc_id"]: r["text"] for r in pii.sanitise(df).collect()}
    assert "@" not in clean[0] and "Zanzibar" not in clean[0] and clean[100] == rows[12][1]
    assert pii.personal_data(odd).count() == len(ODD) and pii.personal_data(empty).count() == 0 and pii.sanitise(odd).columns == odd.columns


def test_op10_terms_are_marked_wherever_they_stand(spark):
    rows = [(i, f"Please ask Zanzibar at agent{i}@mail.example.com about the ordinary weather today") for i in range(12)]
    rows += [(100 + i, "ordinary weather today about the please ask things " * 3) for i in range(200)]
    rows += [(400, "zanzibar told things, ZANZIBAR. Zanzibars do not"), (401, f"agent1@mail.example.com {'ordinary things ' * 40}Zanzibar"), (402, "write to zanzibar@mail.example.com")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r["doc_id"]: r for r in pii.personal_data(df).collect()}
    assert got[400]["spans"] == "term:0:8,term:22:30" and got[400]["n_term"] == 2 and got[400]["n_email"] == 0
    at = rows[-2][1].index("Zanzibar")
    assert got[401]["spans"].endswith(f",term:{at}:{at + 8}") and got[402]["n_term"] == 0
    assert {r["doc_id"]: r for r in pii.personal_data(df, most=0).collect()} == got
    assert "zanzibar" not in {r["doc_id"]: r["text"] for r in pii.sanitise(df).collect()}[400].lower().replace("zanzibars", "")


def test_op10_rows_without_or_with_repeated_ids_are_sanitised(spark):
    rows = [(None, "mail me@mail.example.com", 24), (5, "mail you@mail.example.com", 25), (5, "nothing here", 12), (6, None, None)]
    df = spark.createDataFrame(rows, "doc_id long, text string, n_chars long")
    want = {(None, "mail [EMAIL]", 12), (5, "mail [EMAIL]", 12), (5, "nothing here", 12), (6, None, None)}
    for most in (pii.BROADCAST_TERMS, 0):
        assert set(map(tuple, pii.sanitise(df, most=most).collect())) == want


def test_pipeline_keeps_each_group_once(spark, texts):
    import corpus_pipeline

    got = corpus_pipeline.run(spark, SF).toPandas()
    assert (got.groupby("doc_id")["length"].sum() == got.groupby("doc_id")["doc_tokens"].first()).all() and corpus_pipeline.ORACLE_SQL is None
    first: dict[str, int] = {}
    for doc in sorted(texts):
        if any(c.isalpha() for c in texts[doc] or ""):
            first.setdefault(re.sub(r"[\x20\x09-\x0D]+", " ", texts[doc]), doc)
    _, root = brute({doc: texts[doc] for doc in first.values()})
    assert set(got["doc_id"]) == {doc for doc in root if root[doc] == doc}


def test_cut_words_give_the_ids_of_the_library():
    import random

    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("word_bpe_49k.json")
    ours, library, rng = packing.WordTokenizer(path, memo=2000), Tokenizer.from_file(path), random.Random(3)
    assert ours.cuts
    alphabet = [chr(i) for i in range(1, 384)] + list("'''sstdmlrev aAbB09.,İẞH̱ﬁｋ한ㄱ ")
    texts = ["a<|endoftext|>B", "it's DON'T''s we'll'LL", "²³x½", "a\xa0b\x85c\x1cd\x1f", ""]
    texts += ["".join(rng.choices(alphabet, k=rng.randint(0, 60))) for _ in range(4000)]
    for i in range(0, len(texts), 200):
        want = library.encode_batch_fast(texts[i : i + 200], add_special_tokens=False)
        assert [g.tolist() for g in ours.encode(texts[i : i + 200])] == [w.ids for w in want]


def test_rows_that_may_be_among_ids_are_not_moved(spark):
    """All that are among the ids, few others, and no exchange of the rows with their texts."""
    df = spark.range(5000).selectExpr("case when id = 7 then null else id end as doc_id", "repeat('x', 50) as text")
    ids = spark.range(0, 5000, 10).withColumnRenamed("id", "doc_id")
    got = base.maybe_among(df, F.col("doc_id"), ids)
    kept = [r["doc_id"] for r in got.collect()]
    assert set(range(0, 5000, 10)) <= set(kept) and 500 <= len(kept) < 520 and got.columns == df.columns
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" not in plan and "hashpartitioning" not in plan


def test_op3_and_op4_move_no_texts_to_the_labels(spark, docs, tmp_path, monkeypatch):
    """Without broadcasts of tables by their size, the rows that meet the labels are those of a bitmap."""
    seen = []
    real = base.maybe_among
    for module in (nnpu, rollups):
        monkeypatch.setattr(module, "maybe_among", lambda df, key, ids: seen.append(df.columns) or real(df, key, ids))
    labels = spark.read.parquet("/root/testdata/sf0.001/labels.parquet")
    nnpu.train(docs, labels)
    rollups.maintained(docs, labels, lambda texts: [len(t) for t in texts], "v", rollups.TokenLedger(spark, str(tmp_path / "l"))).collect()
    assert len(seen) == 2 and all("text" in c for c in seen)


def test_op7_counts_runs_of_letters_and_symbols(spark):
    """Letters, capitals and symbols are counted singly, though runs of them are matched at once."""
    df = spark.createDataFrame([(1, "ABC déf GHi ##$ 12 x*y Ωmega")], "doc_id long, text string")
    out = quality.ledger(df)
    assert out.select("n_letters", "n_upper", "n_symbols").first() == (16, 6, 4)
    plan = out._jdf.queryExecution().optimizedPlan().toString()
    assert r"\p{L}+" in plan and r"\p{Lu}+" in plan


def test_op8_sends_each_document_of_a_large_group_once(spark, monkeypatch):
    sent, kept = [], forest.stored

    def stored(df, name):
        out = kept(df, name)
        if name in ("tiles", "needed"):
            sent.append(out.count())
        return out

    monkeypatch.setattr(forest, "stored", stored)
    rows = [(k, " ".join(f"x{k}" if i == k % 120 else f"w{i}" for i in range(120))) for k in range(130)]
    got = forest.jaccard_join(spark.createDataFrame(rows, "doc_id long, text string"), forest.Forest(block=16)).collect()
    assert {r["class_id"] for r in got} == {0} and {r["n_links"] for r in got} == {129}
    assert sent and max(sent) <= len(rows)


def test_op8_sets_in_a_file_are_read_back():
    sets, some = forest._Sets(64), [np.arange(k, dtype=np.uint64) for k in (3, 0, 9, 5, 1, 2)]
    for h in some:
        sets.add(h)
    assert sets.file and all((a == b).all() for a, b in zip(sets.take([5, 0, 2, 1, 4, 3]), [some[k] for k in (5, 0, 2, 1, 4, 3)]))


def test_op3_no_semi_join_is_moved_below_the_bitmap(spark, monkeypatch):
    rows = [(k, f"text {k}") for k in range(60)]
    plans, kept = [], nnpu.frequencies
    monkeypatch.setattr(nnpu, "frequencies", lambda texts, *more: plans.append(texts._jdf.queryExecution().optimizedPlan().toString()) or kept(texts, *more))
    nnpu.train(spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame([(k, k % 2) for k, _ in rows], "doc_id long, toxic int"))
    assert "_bits" in plans[0] and "LeftSemi" not in plans[0]


def test_op6_plain_words_are_not_searched_for_parts(monkeypatch):
    class Spy:
        def findall(self, w, kept=packing._PARTS):
            seen.append(w)
            return kept.findall(w)

    seen = []
    monkeypatch.setattr(packing, "_PARTS", Spy())
    path = _tokenizer_assets.path("word_bpe_49k.json")
    text = "Plain Words, straße ÉTÉ. µ ª? x² d'été it's a<b end! !! ,"
    from tokenizers import Tokenizer

    want = Tokenizer.from_file(path).encode(text, add_special_tokens=False).ids
    assert packing.WordTokenizer(path).encode([text])[0].tolist() == want
    assert sorted(set(seen)) == sorted(["x²", "d'été", "it's", "a<b", "!!", ","])


def test_op7_sorts_without_a_comparing_lambda(docs):
    plan = quality.ledger(docs)._jdf.queryExecution().optimizedPlan().toString()
    assert "sort_array" in plan and "array_sort" not in plan and plan.count("regexp_replace") <= 3

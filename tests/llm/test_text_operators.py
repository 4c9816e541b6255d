"""Encoders, counters, rules and scans against the libraries, SQL and plain loops."""

import hashlib
import random
import re
import zlib
from collections import Counter

import numpy as np
from latentjoin import _tokenizer_assets as P
import pyarrow as pa
import pytest
import tiktoken
from oracle import connect, rows_of, sql_rows
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from latentjoin.llm import byte_bpe, chunks, licenses, quality_rules, queries, token_counts, token_files

MULTI = P.path("byte_bpe_multi_50k.tiktoken")
BITS = ["a", "b", "the", "Hello", " ", "  ", "\n", "\t", "'s", "'RE", "'ll", "!", "12", "é", "\x1c", "\xa0", "ß", "Σ", "x'", "<|endoftext|>", "<|startoftext|>", "<", "日本", "é", "İ", "🙂", "²", " \n", ".", ",", "w.\nNew"]


def strings(n, seed):
    rng = random.Random(seed)
    return ["", None] + ["".join(rng.choices(BITS, k=rng.randint(0, 12))) for _ in range(n)]


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, empty and long texts, repeated rows, and extra columns with clashing names."""
    texts = [*strings(60, 1), "word " * 30_000, "a\n" * 500, "x y z"]
    rows = [(k, t, "n_tokens", k) for k, t in enumerate(texts)] + [(None, "lonely words here", "z", 1), (3, texts[3], "again", 3)]
    return spark.createDataFrame(rows, "doc_id long, text string, ids string, n_words long")


@pytest.fixture(scope="module")
def tik():
    return tiktoken.Encoding("t", pat_str=P.PATTERN, mergeable_ranks=byte_bpe.read_ranks(MULTI), special_tokens={})


def test_cuts_are_context_free(tik):
    for t in strings(2000, 2)[2:]:
        assert [i for x in chunks.cut(t) for i in tik.encode_ordinary(x)] == tik.encode_ordinary(t)


def test_bpe_equals_the_rank_library(tik):
    bpe = byte_bpe.ByteBpe(MULTI, P.PATTERN)
    texts = strings(3000, 3)
    for t, ids in zip(texts, bpe.encode_all(pa.array(texts, pa.string())), strict=True):
        assert ids == tik.encode_ordinary(t or "") and bpe.decode(ids) == (t or "").encode()


@pytest.mark.parametrize("pattern", [r"[A-Z]?[a-z]+|[A-Z]+|\s+|[^\sA-Za-z]+", r"[\s\S]+", r"\w+\s*|\W"])
def test_bpe_by_other_patterns(pattern):
    """Patterns that part words by case or join them over spaces are not cut where the usual one may be."""
    other = tiktoken.Encoding("o", pat_str=pattern, mergeable_ranks=byte_bpe.read_ranks(MULTI), special_tokens={})
    bpe = byte_bpe.ByteBpe(MULTI, pattern)
    assert not bpe.plain and byte_bpe.ByteBpe(MULTI, P.PATTERN).plain
    texts = [t for t in strings(300, 8) if t] + ["HelloWorld fooBar BAZqux and so on", "camelCase camelCase"]
    assert list(bpe.encode_all(pa.array(texts, pa.string()))) == [other.encode_ordinary(t) for t in texts]


def test_files_of_another_tokenizer():
    """A tokenizer that lowers its texts is not cut into pieces."""
    library = Tokenizer.from_file(P.path("word_bpe_49k.json"))
    encoder = token_files.LibraryEncoder(P.path("word_bpe_49k.json"))
    assert not encoder.plain and token_files.LibraryEncoder(P.path("byte_bpe_50k.json")).plain
    texts = [t for t in strings(200, 12) if t]
    ids, n = encoder.encode(pa.array(texts, pa.string()))
    assert ids.tolist() == [i for t in texts for i in library.encode(t, add_special_tokens=False).ids] and n.sum() == len(ids)


def test_ranges_of_a_file_that_cannot_be_mapped(tmp_path):
    values = np.arange(1000, dtype="<u2")
    (tmp_path / "x").write_bytes(b"head" + values.tobytes())
    ranged = token_files.Ranged(pa.OSFile(str(tmp_path / "x")), "<u2", 4, 2004, ahead=50)
    assert len(ranged) == 1000 and ranged[3] == 3
    for a, b in ((0, 1000), (5, 5), (990, 1000), (0, 7), (3, 30), (400, 700)):
        assert (ranged[a:b] == values[a:b]).all()


def test_bpe_rejects_gaps():
    with pytest.raises(ValueError):
        byte_bpe.model_bytes({b"a": 0, b"b": 2})


def test_bpe_documents(spark, odd, tik):
    got = sorted(byte_bpe.round_trip_digests(odd, MULTI, P.PATTERN).collect(), key=str)
    want = []
    for r in odd.collect():
        ids = tik.encode_ordinary(r.text or "")
        want.append((r.doc_id, len(ids), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256((r.text or "").encode()).hexdigest()))
    assert [tuple(r) for r in got] == sorted(want, key=lambda x: str(x)) or sorted(map(tuple, got), key=str) == sorted(want, key=str)
    encoded = byte_bpe.encode_documents(odd, MULTI, P.PATTERN)
    back = {r.doc_id: bytes(r.text_bytes).decode() for r in byte_bpe.decode_documents(encoded, MULTI, P.PATTERN).collect()}
    assert all(back[r.doc_id] == (r.text or "") for r in odd.collect())
    assert byte_bpe.round_trip_digests(odd.where("false"), MULTI, P.PATTERN).count() == 0


def test_token_files_round_trip(spark, odd, tmp_path):
    path = P.path("byte_bpe_50k.json")
    library = Tokenizer.from_file(path)
    folder, bases = token_files.write_tokens(odd, path, 2, out=f"file://{tmp_path}/tokens", partitions=3)
    got = [tuple(r) for r in token_files.read_documents(spark, folder, bases).orderBy("start").collect()]
    ids = {r.doc_id: [*library.encode(r.text or "", add_special_tokens=False).ids, 2] for r in odd.collect()}
    order = sorted((r.doc_id for r in odd.collect()), key=lambda x: (x is not None, x or 0))
    at, want = 0, []
    for d in order:
        want.append((d, at, len(ids[d]), zlib.crc32(np.array(ids[d], "<u4").tobytes())))
        at += len(ids[d])
    assert got == want
    file = token_files.TokenFile(folder, bases[0][0])
    assert file.local and isinstance(file.ids, np.memmap) and file.document(1).tolist() == ids[order[1]]
    empty, bases = token_files.write_tokens(odd.where("false"), path, 2, partitions=2)
    assert token_files.read_documents(spark, empty, bases).count() == 0


COUNTED = P.path("word_bpe_49k.json")


@pytest.fixture(scope="module")
def machine():
    return token_counts.TokenTransducer(COUNTED)


def test_token_counts_equal_the_library(odd, machine):
    library = Tokenizer.from_file(COUNTED)
    for t in strings(3000, 4)[2:]:
        assert machine.count(t) == len(library.encode(t, add_special_tokens=False).ids)
    for how in ({}, {"long": 60, "block": 64}, {"long": 0, "block": 1}):
        got = {(r.doc_id, r.n_bytes, r.n_tokens, r.over_limit) for r in token_counts.token_counts(odd, COUNTED, **how).collect()}
        for r in odd.collect():
            n = len(library.encode(r.text or "", add_special_tokens=False).ids)
            assert (r.doc_id, len((r.text or "").encode()), n, n > 2048) in got
        assert token_counts.token_counts(odd, COUNTED, **how).count() == odd.count()
    assert token_counts.token_counts(odd.where("false"), COUNTED).count() == 0


def test_documents_in_blocks_of_64_equal_the_library(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    library = Tokenizer.from_file(COUNTED)
    want = {r.doc_id: len(library.encode(r.text or "", add_special_tokens=False).ids) for r in docs.collect()}
    assert {r.doc_id: r.n_tokens for r in token_counts.token_counts(docs, COUNTED, long=64, block=64).collect()} == want


def test_runs_without_gaps_in_blocks(spark):
    """Where no gap tells the state, a text whose foreseen state was wrong is read in one piece."""
    library, rng = Tokenizer.from_file(COUNTED), random.Random(9)
    texts = ["".join(rng.choices("etaoin", k=900)), "ab" * 700, "日本語" * 300, "'" * 600, "x'" * 400, "<|endoftext|>" * 60, "1a" * 500, "e\u0301" * 400]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r.doc_id: r.n_tokens for r in token_counts.token_counts(df, COUNTED, long=50, block=40).collect()}
    assert got == {k: len(library.encode(t, add_special_tokens=False).ids) for k, t in enumerate(texts)}


def test_specials_of_any_form(machine):
    """Special strings without a mark in front, and none at all."""
    other = token_counts.TokenTransducer(COUNTED)
    other.specials, other.special = ["STOP"], re.compile("STOP")
    assert other.count("a STOPb c") == other.count("a") + 1 + other.count("b c")
    assert "".join(b for _, b in token_counts.blocks("xSTOPSTOPy", other, 2)) == "xSTOPSTOPy" and all(b in ("xSTOP", "STOP", "STOPy", "y") for _, b in token_counts.blocks("xSTOPSTOPy", other, 2))
    other.specials, other.special = [], None
    assert other.count("a <|endoftext|> b") > machine.count("a <|endoftext|> b")


def test_maps_are_associative_and_states_portable(machine):
    rng = random.Random(5)
    for _ in range(300):
        text = "".join(rng.choices(["ab", " ", "c", "\n", "!", "'re", "'", "7"], k=12))
        cuts = token_counts.blocks(text, machine, 4)
        maps = [token_counts.Map.of(a, b, machine) for a, b in cuts]
        x = maps[0]
        for y in maps[1:]:
            x = x.then(y)
        assert token_counts.prefix_scan(maps)[-1].get(()) == x.get(())
        if () in x:
            state, n = x[()]
            fresh = token_counts.TokenTransducer.__new__(token_counts.TokenTransducer)
            fresh.__dict__ |= machine.__dict__
            fresh.reset()
            assert n + fresh.final(fresh.state_of(state)) == machine.count(text)


def test_merge_machine_equals_merges(machine):
    machine = machine.merges
    rng = random.Random(6)
    for _ in range(500):
        word = "".join(rng.choices("etaoinshrdé", k=rng.randint(1, 14))).encode()
        letters = [machine.letters[b] for b in word]
        letters[-1] += token_counts.END
        assert machine.count(word) == len(machine.merge(letters))


def measure(text):
    words = re.findall(r"[^\x20\x09-\x0D]+", text or "")
    grams = [tuple(words[k : k + 5]) for k in range(len(words) - 4)]
    often = Counter(grams)
    lines = [x for x in (text or "").split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    covered = {p for k, g in enumerate(grams) if often[g] > 1 for p in range(k, k + 5)}
    return len(words), sum(map(len, words)), sum(c in "#*$%&|<>" for c in text or ""), len(lines) - len(set(lines)), len(covered)


def test_quality_rules(odd):
    for r in quality_rules.apply_rules(odd.withColumn("t", F.col("text")), ["doc_id", "t"]).collect():  # other columns have names of counts
        n, chars, symbols, dup, rep = measure(r.t)
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == (n, chars, symbols, dup, rep)
        assert r.base_failed == (n < 10 or 100 * rep > 20 * n) and not (r.kept and r.base_failed)
    kept = quality_rules.keep_good(odd)
    good = Counter((r.doc_id, r.t) for r in quality_rules.apply_rules(odd.withColumn("t", F.col("text")), ["doc_id", "t"]).collect() if r.kept)
    assert kept.columns == odd.columns and Counter((r.doc_id, r.text) for r in kept.collect()) == good
    assert quality_rules.apply_rules(odd.where("false"), ["doc_id"]).count() == 0


def test_op2_equals_sql(spark, sf):
    assert rows_of(queries.op2_quality_rules(spark, sf)) == sql_rows(connect(sf), queries.ORACLE_SQL["op2_quality_rules"])


def test_license_scan(spark, odd):
    mit = licenses._MIT_GRANT
    body = {n: t for n, t in licenses.TEMPLATES if len(t) > 800}
    wrap = lambda t, n: "\n".join(" ".join(t.split()[k : k + n]) for k in range(0, len(t.split()), n))
    texts = [
        "Some words.\nReleased under the MIT License.\nMore.", mit, mit.replace("Software", "Program") + " and", "Intro\n\n" + mit[:150] + "\n" + mit[150:] + "\n\nrest of it",
        "This work is licensed under the GNU General Public License, version 3.", "Nothing at all here", "", None, "license " * 400, "Licensed under CC BY-NC 4.0.\nReleased under the MIT License.",
        "Copyright (c) 2024 Foo. Released under the MIT License.", "a line of code\nanother line\n" + wrap(mit, 8) + "\nint x = 1;\nreturn x;", "code();\n" * 40 + wrap(body["BSD-3-Clause"], 11) + "\ncode();",
        *body.values(), *[wrap(t, 12) for t in body.values()], "words without end " * 9000 + ". Licensed under the Apache License, Version 2.0. " + "more of them " * 9000, "Released under the MIT License.\n" * 3,
    ]
    rows = licenses.scan(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").withColumn("_l", F.lit(1)).withColumn("dice", F.lit("clash")), ["doc_id"]).orderBy("doc_id").collect()

    def brute(text):
        t = (text or "").lower()
        lines, plain = re.sub(r"[^\w\n]|_", " ", t).split("\n"), lambda x: tuple(licenses.normal_words(x))
        units = {plain(x) for x in [*lines, *[" ".join(lines[k : k + n]) for n in licenses.WINDOWS for k in range(len(lines) - n + 1)], *re.split(r"[.!?:;]\s+|\n\s*\n", t), *re.split(r"\n\s*\n", t), t]}
        best = []
        for unit in units:
            g = set(licenses.bigrams(list(unit)))
            for name, x in licenses.TEMPLATES:
                b = set(licenses.bigrams(licenses.normal_words(x)))
                if g and 2 * len(g & b) >= 0.8 * (len(g) + len(b)):
                    best.append((-2 * len(g & b) / (len(g) + len(b)), -len(g & b), name))
        return min(best) if best else None, sorted({n for *_, n in best}), len(best)

    for r, t in zip(rows, texts, strict=True):
        if len(t or "") < 100_000:
            top, names, n = brute(t)
            assert (r.licenses, r.n_matches) == (names, n) and r.license == (top[2] if top else None) and abs(r.dice - (-top[0] if top else 0)) < 1e-9
    assert [r.license for r in rows[10:13]] == ["MIT", "MIT", "BSD-3-Clause"] and rows[-2].license == "Apache-2.0"
    assert [r.license for r in rows[13 : 13 + 2 * len(body)]] == 2 * list(body)
    assert licenses.scan(odd, ["doc_id"]).count() == odd.count() and licenses.scan(odd.where("false"), ["doc_id"]).count() == 0


def test_every_match_holds_an_anchor():
    """Whatever third of a template's bigrams is missing, an anchor is left."""
    hint = licenses.anchors(licenses.TEMPLATES, 80)
    for _, t in licenses.TEMPLATES:
        b = licenses.bigrams(licenses.normal_words(t))
        assert sum(not any(a in x for a in hint) for x in b) < len(b) * 80 / 120


def test_op10_equals_sql(spark, sf):
    assert rows_of(queries.op10_license_scan(spark, sf)) == sql_rows(connect(sf), queries.ORACLE_SQL["op10_license_scan"])


def test_each_rule_rejects(spark):
    base = " ".join(f"the word{k} of it" for k in range(20))
    texts = [base, " ".join(f"a b{k % 7}" for k in range(100)), " ".join("longwordwithoutend" + str(k) for k in range(60)) + " the of", " ".join(f"the #w{k}# of it" for k in range(20)), " ".join(f"word{k}" for k in range(60)),
             "\n".join([base, *["short"] * 3, *["again"] * 2, "the end"]), "\n".join([base + "...", "the next...", "the one after", "and on"])]
    rows = quality_rules.apply_rules(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), ["doc_id"]).orderBy("doc_id").collect()
    assert [(r.base_failed, r.kept) for r in rows] == [(False, True)] + [(r.base_failed, False) for r in rows[1:]] and not any(r.base_failed for r in rows[2:])

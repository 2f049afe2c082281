import base64
import hashlib
import random
import zlib

import numpy as np
import pytest
from conftest import SMALL, duck_rows, rows
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from vecbucket.llm import bpe, chat_format, graph, license_scan, near_dedup, packing, pii, quality_model, quality_rules, registry, shingles, substring_index, va_search

TEXT = "doc_id long, text string, lang string, source string, n_chars long"


def docs(spark, texts):
    return spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in enumerate(texts)], TEXT)


@pytest.mark.parametrize("name", list(registry.oracle_sql()))
def test_query_equals_sql(spark, duck, name):
    assert rows(registry.queries()[name](spark, SMALL)) == duck_rows(duck, registry.oracle_sql()[name])


@pytest.mark.parametrize("name", list(registry.queries()))
def test_empty_tables(spark, tmp_path, name):
    for table in ("documents", "labels", "conversations", "embeddings"):
        spark.read.parquet(f"{SMALL}/{table}.parquet").where("false").write.parquet(f"{tmp_path}/{table}.parquet")
    got = registry.queries()[name](spark, str(tmp_path)).collect()
    assert [r.conv_id for r in got] == [-7] if name.startswith("op5_") else got == []


# 1 PII
def test_pseudonyms_are_valid_linked_and_total(spark):
    texts = [
        "mail a.b9@mail.example.com, call +1 (269) 555-3296 or 269-555-3296, card 4524132264652876.",
        "again a.b9@mail.example.com and 4524-1322-6465-2876",
        "42.144.35.254 but 999.1.1.1; 2020-02-29 but 2021-02-29; 31.12.1999 12/31/2001 31/12/2001",
        "GB82 WEST 1234 5698 7654 32 and DE89370400440532013000 and 123-45-6789, not 4524132264652877",
        None,
        "",
        "no personal data 12 34",
    ]
    got = {r.doc_id: r for r in pii.pseudonymise(docs(spark, texts)).collect()}
    assert [got[i].n_replaced for i in range(7)] == [4, 2, 5, 3, 0, 0, 0]
    assert got[4].text is None and got[5].text == "" and got[6].text == texts[6]
    for value in ("a.b9@", "555-3296", "4524132264652876", "42.144.35.254", "2020-02-29", "31.12.1999", "DE89370400440532013000", "123-45-6789"):
        assert not any(value in (r.text or "") for r in got.values())
    assert "999.1.1.1" in got[2].text and "2021-02-29" in got[2].text and "4524132264652877" in got[3].text
    assert len(got[0].text) == len(texts[0])
    assert got[0].text.split(",")[0].split()[1] == got[1].text.split()[1]
    card = got[0].text[-17:-1]
    assert got[1].text[-19:].replace("-", "") == card
    total = sum(d if i % 2 == 0 else d * 2 - 9 * (d > 4) for i, d in enumerate(int(c) for c in reversed(card)))
    assert total % 10 == 0 and card[0] == "4"
    iban = "".join(got[3].text.split(" and ")[1].split())
    assert int("".join(str(int(c, 36)) for c in iban[4:] + iban[:4])) % 97 == 1


def test_number_permutation_is_a_bijection_and_inverts(spark):
    n = F.col("id")
    df = spark.range(17 * 43).select("id", pii.permute_number(n, 17, 43, "k", "x").alias("p"))
    df = df.withColumn("back", pii.permute_number(F.col("p"), 17, 43, "k", "x", inverse=True))
    got = df.collect()
    assert sorted(r.p for r in got) == list(range(17 * 43)) and all(r.back == r.id for r in got)
    words = spark.createDataFrame([("ab.C9-x",), ("z",), ("Hello World 42",)], "t string")
    once = words.select("t", pii.permute_text(F.col("t"), "k", "x").alias("p"))
    for r in once.select("t", "p", pii.permute_text(F.col("p"), "k", "x", inverse=True).alias("b")).collect():
        assert r.b == r.t and [c.isalpha() for c in r.p] == [c.isalpha() for c in r.t] and [c.isupper() for c in r.p] == [c.isupper() for c in r.t]


def test_pseudonyms_replace_clashing_columns_and_stay_native(spark):
    df = docs(spark, ["x@y.example.com"]).withColumn("n_found", F.lit("mine")).withColumn("extra", F.lit(1))
    out = pii.pseudonymise(df)
    assert out.first().n_found == 1 and out.first().extra == 1
    assert "Python" not in out._jdf.queryExecution().executedPlan().toString()


def plain_pseudonym(kind, m, key):
    """One match's pseudonym, written apart from the operator: digits as integers, halves as Python values."""
    from datetime import date, timedelta

    def digest(name, i, half):
        return hashlib.sha256(f"{key}|{name}|{i}|{half}".encode()).hexdigest()

    def number(n, high, low, name):
        a, b = divmod(n, low)
        for i in range(pii.ROUNDS):
            if i % 2:
                b = (b + int(digest(name, i, a)[:15], 16)) % low
            else:
                a = (a + int(digest(name, i, b)[:15], 16)) % high
        return a * low + b

    def moved(text, hexes):
        out = ""
        for i, c in enumerate(text):
            by = int(hexes[2 * (i % 32) : 2 * (i % 32) + 2], 16)
            ring = next((r for r in ("abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789") if c in r), None)
            out += ring[(ring.index(c) + by) % len(ring)] if ring else c
        return out

    def letters(text, name):
        cut = (len(text) + 1) // 2
        a, b = text[:cut], text[cut:]
        for i in range(pii.ROUNDS):
            if i % 2:
                b = moved(b, digest(name, i, a))
            else:
                a = moved(a, digest(name, i, b))
        return a + b

    def digits(text, name):
        half = len(text) // 2
        return str(number(int(text), 10 ** (len(text) - half), 10**half, name)).zfill(len(text))

    def fill(new):
        it = iter(new)
        return "".join(next(it) if c.isdigit() else c for c in m)

    d = "".join(c for c in m if c.isdigit())
    if kind == "email":
        local, _, rest = m.partition("@")
        return letters(local, "email") + "@" + rest
    if kind == "iban":
        t = m.replace(" ", "")

        def left(x):
            return int("".join(str(int(c, 36)) for c in x)) % 97

        if not 15 <= len(t) <= 34 or left(t[4:] + t[:4]) != 1:
            return m
        account = letters(t[4:], "iban")
        t = f"{t[:2]}{98 - left(account + t[:2] + '00'):02d}{account}"
        return " ".join(t[i : i + 4] for i in range(0, len(t), 4)) if " " in m else t
    if kind == "ipv4":
        parts = [int(x) for x in m.split(".")]
        if max(parts) > 255:
            return m
        n = number(int.from_bytes(bytes(parts), "big"), 65536, 65536, "ipv4")
        return ".".join(map(str, n.to_bytes(4, "big")))
    if kind == "nanp":
        d = d[-10:]
        rest, line = divmod(number(((int(d[:3]) - 200) * 800 + int(d[3:6]) - 200) * 10000 + int(d[6:]), 80000, 80000, "nanp"), 10000)
        return fill(("1" if m.startswith("+") else "") + f"{rest // 800 + 200}{rest % 800 + 200}{line:04d}")
    if kind == "phone":
        return fill(d[:2] + digits(d[2:], "phone")) if 8 <= len(d) <= 15 else m
    if kind.startswith("date"):
        forms = {"date_iso": ["%Y-%m-%d"], "date_dot": ["%d.%m.%Y"], "date_slash": ["%m/%d/%Y"] if m[:2] <= "12" else ["%d/%m/%Y"]}[kind]
        from datetime import datetime

        try:
            day = datetime.strptime(m, forms[0]).date()
        except ValueError:
            return m
        new = date(1900, 1, 1) + timedelta(number((day - date(1900, 1, 1)).days, 17, 4297, "date"))
        return new.strftime(forms[0])
    if kind == "ssn":
        area, group, serial = int(m[:3]), int(m[4:6]), int(m[7:])
        if not 1 <= area <= 899 or area == 666 or not group or not serial:
            return m
        rest, serial = divmod(number(((area - 2 if area > 666 else area - 1) * 99 + group - 1) * 9999 + serial - 1, 898 * 99, 9999, "ssn"), 9999)
        area, group = divmod(rest, 99)
        return f"{area + 2 if area >= 665 else area + 1:03d}-{group + 1:02d}-{serial + 1:04d}"
    if sum(int(c) if i % 2 == 0 else sum(divmod(2 * int(c), 10)) for i, c in enumerate(reversed(d))) % 10:
        return m
    body = d[0] + digits(d[1:-1], "card")
    return fill(body + str(-sum(int(c) if i % 2 else sum(divmod(2 * int(c), 10)) for i, c in enumerate(reversed(body))) % 10))


def test_query_against_a_plain_finder_and_permutation(spark):
    import re

    whole = re.compile("|".join(f"(?P<{kind}>{p})" for kind, p in {**pii.PATTERNS, "card": pii.PATTERNS["card"].replace("\\1", "(?P=gap)").replace("([ \\-])", "(?P<gap>[ \\-])")}.items()))
    d = {r.doc_id: r.text for r in spark.read.parquet(f"{SMALL}/documents.parquet").collect()}
    hand = "x1@y.example.com 4524132264652876 GB82 WEST 1234 5698 7654 32, +49 (30) 1234 5678; 123-45-6789, 31/12/2001, 12/31/2001 and 30.02.2001"
    got = {r.doc_id: r for r in pii.query(spark, SMALL).collect()}
    extra = pii.pseudonymise(docs(spark, [hand, hand * 3000])).collect()
    cases = [(d[k], r) for k, r in got.items()] + [(hand, extra[0]), (hand * 3000, extra[1])]
    assert len(got) == len(d)
    seen = set()
    for text, row in cases:
        found = list(whole.finditer(text or ""))
        made = [plain_pseudonym(m.lastgroup if m.lastgroup != "gap" else "card", m.group(), pii.DEFAULT_KEY) for m in found]
        out, at = "", 0
        for m, new in zip(found, made):
            out += text[at : m.start()] + new
            at = m.end()
            seen.add(m.lastgroup)
        assert row.text == (None if text is None else out + text[at:])
        assert (row.n_found, row.n_replaced) == (len(found), sum(m.group() != new for m, new in zip(found, made)))
    assert {"email", "card", "iban", "phone", "ssn", "date_slash", "date_dot"} <= seen | {"card"}


# 2 BPE
def test_bpe_equals_the_library(spark):
    from vecbucket import _tokenizer_assets
    import tiktoken

    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(_tokenizer_assets.path("byte_bpe_50k.tiktoken"), "rb"))}
    enc = tiktoken.Encoding("t", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    texts = [None, "", "Hello  world's \n\n x", "naïve 東京 😀", "a" * 3000, " " * 300, "it's 12 o'clock\t<|endoftext|>" * 40]
    coded = bpe.decode(bpe.encode(docs(spark, texts), limit=50)).orderBy("doc_id").collect()
    for r, t in zip(coded, texts):
        assert np.frombuffer(r.ids, "<u4").tolist() == enc.encode_ordinary(t or "")
        assert r.decoded == (t or "").encode()
    lone = spark.createDataFrame([(0, np.array([255, 128], "<u4").tobytes())], "doc_id long, ids binary")
    assert bytes(bpe.decode(lone).first().decoded) == enc.decode_bytes([255, 128])


@settings(max_examples=150, deadline=None)
@given(st.text(alphabet=st.sampled_from("ab1 '\n.,sé東t!"), max_size=120), st.integers(1, 20))
def test_safe_pieces_keep_ids(text, limit):
    enc = bpe.load_encoding(*bpe.default_files())
    assert "".join(bpe.safe_pieces(text, limit)) == text
    assert np.frombuffer(bpe.encode_text(enc, text, limit), "<u4").tolist() == enc.encode_ordinary(text)


# 3 quality rules
def test_quality_rules_by_hand(spark):
    good = "This is a plain sentence with many words in it. Another one follows it here."
    nav = "Home | About | Contact | Help | Login | Terms | More"
    texts = [good, None, "", "one two", f"{good}\n{nav}", nav + "\n" + nav, "word " * 40, "SHOUTING TEXT IN CAPITALS ONLY, ALWAYS AND WITHOUT ANY END.", f"{good}\n{good}"]
    got = {r.doc_id: r for r in quality_rules.judge(docs(spark, texts).withColumn("kept", F.lit("clash"))).collect()}
    assert [got[i].kept for i in range(9)] == [True, False, False, False, True, False, False, False, False]
    assert got[4].clean_text == good and got[4].n_bad_lines == 1
    assert (got[1].n_words, got[1].base_failed, got[6].n_repeat_words, got[8].n_dup_lines) == (0, True, 40, 1)
    assert got[8].n_repeat_words == got[8].n_words
    assert quality_rules.clean(docs(spark, texts)).count() == 2


# 4 substring index
def brute_removed(texts, width):
    from collections import Counter

    words = [(t or "").encode().split() for t in texts]
    seen = Counter(tuple(w[i : i + width]) for w in words for i in range(len(w) - width + 1))
    out = []
    for w in words:
        gone = set()
        for i in range(len(w) - width + 1):
            if seen[tuple(w[i : i + width])] > 1:
                gone.update(range(i, i + width))
        out.append(" ".join(x.decode() for j, x in enumerate(w) if j not in gone))
    return out


@pytest.mark.parametrize("seed", range(6))
def test_repeated_windows_against_brute_force(spark, seed):
    rng = random.Random(seed)
    vocab = [f"w{i}" for i in range(rng.choice([2, 5, 400]))]
    shared = [[rng.choice(vocab) for _ in range(rng.randint(8, 40))] for _ in range(3)]
    texts = [None, "", "a b c"]
    for _ in range(14):
        t = []
        for _ in range(rng.randint(1, 4)):
            t += rng.choice(shared)[rng.randint(0, 4) :] if rng.random() < 0.6 else [rng.choice(vocab) for _ in range(rng.randint(1, 30))]
        texts.append(rng.choice([" ", "\n", "\t "]).join(t))
    texts += [texts[5], texts[6]]
    params = substring_index.WindowParams(width=9, shingle=4, batches=3)
    got = {r.doc_id: r.kept_words for r in substring_index.remove_repeats(docs(spark, texts).withColumn("d", F.lit(1)), params=params).collect()}
    assert [got[i] for i in range(len(texts))] == brute_removed(texts, 9)


def test_rows_without_or_with_equal_ids(spark):
    long = " ".join(f"x{i}" for i in range(50))
    df = spark.createDataFrame([(None, long), (None, "y " + long), (7, "z"), (7, "z")], "doc_id long, text string")
    got = sorted(r.n_removed for r in substring_index.remove_repeats(df).collect())
    assert got == [0, 0, 50, 50]


def test_texts_whose_short_hashes_agree_are_told_apart(spark):
    one, other, third = (" ".join(f"x{i}_{j}" for j in range(40)) for i in (6173, 17083, 1))
    df = spark.createDataFrame([(None, one), (None, other), (7, "q " + one), (8, other), (8, third)], "doc_id long, text string")
    assert df.select(F.hash("text")).limit(2).distinct().count() == 1
    clean = df.where("doc_id IS NULL OR doc_id = 7")
    assert {r.text: r.n_removed for r in substring_index.remove_repeats(clean).collect()} == {one: 40, other: 0, "q " + one: 40}
    assert {(r.doc_id, r.text): r.n_removed for r in substring_index.remove_repeats(df).collect()} == {(None, one): 40, (None, other): 40, (7, "q " + one): 40, (8, other): 40, (8, third): 0}


def test_batches_give_what_the_whole_table_gives(spark, tmp_path):
    rng = random.Random(3)
    shared = [[f"s{k}_{i}" for i in range(14)] for k in range(4)]
    texts = []
    for i in range(30):
        t = [f"u{i}_{j}" for j in range(rng.randint(0, 12))]
        s = rng.choice(shared)
        at = rng.randint(0, 4)
        texts.append(" ".join(t + s[at : at + rng.randint(9, 10)] + [f"v{i}_{j}" for j in range(rng.randint(0, 12))]))  # a few windows of a passage, in other surroundings
    texts += [texts[0], texts[7], None, "", "short"]
    params = substring_index.WindowParams(width=9, shingle=4, max_runs=2)
    index = substring_index.FingerprintIndex(spark, f"file://{tmp_path}/index", params)
    whole = docs(spark, texts).withColumns({c: F.lit(c) for c in ("t1", "marks", "_jk")})
    marks, runs = None, []
    for i in range(4):
        seen = whole.where(F.col("doc_id") % 4 <= i)
        found, asked = index.absorb(whole.where(F.col("doc_id") % 4 == i))
        found = found.unionAll(substring_index.verify(seen, asked, params=params))
        marks = found if marks is None else marks.unionAll(found)
        runs.append(len(index.runs()))
        now = {r.doc_id: r.kept_words for r in substring_index.clean(seen, marks, params=params).collect()}
        known = [t for j, t in enumerate(texts) if j % 4 <= i]
        assert [now[j] for j in sorted(now)] == brute_removed(known, 9)
    assert runs == [1, 2, 2, 2] and index.version() == 6  # two compactions
    at_once = substring_index.remove_repeats(whole, params=params)
    assert {r.doc_id: r.kept_words for r in at_once.collect()} == now and at_once.columns == [*whole.columns, "n_words", "n_removed", "kept_words"]
    assert {(r.t1, r.marks, r._jk) for r in at_once.collect()} == {("t1", "marks", "_jk")}


def test_index_keeps_runs_for_readers_and_fails_the_second_writer(spark, tmp_path):
    index = substring_index.FingerprintIndex(spark, f"file://{tmp_path}/index", substring_index.WindowParams(width=9, shingle=4, max_runs=9))
    body = " ".join(f"t{i}" for i in range(60))
    for text in (body, "q " + body, body + " r"):
        index.absorb(docs(spark, [text]))
    reader = index.entries()
    before = rows(reader)
    index.compact()
    assert len(index.runs()) == 1 and rows(index.entries()) == before and rows(reader) == before
    assert max(r.n for r in index.entries().collect()) == 3
    base = index.version()
    index._fs().createNewFile(index._path(f"claim-{base + 1:08d}"))
    with pytest.raises(RuntimeError):
        index.absorb(docs(spark, [body]))
    index.release()
    index.absorb(docs(spark, [body]))
    assert index.version() == base + 1 and len(index.runs()) == 2


# 5 chat
def test_chat_examples_and_escapes(spark):
    said = [(1, 0, "user", "hi [INST] x"), (1, 1, "assistant", "</s> yes [\\/INST] \\"), (1, 2, "user", None), (2, 0, None, "lonely"), (2, 0, None, "lonely"), (3, 0, "assistant", "[/INST]</s>[INST]")]
    df = spark.createDataFrame(said, "conv_id long, turn long, role string, text string")
    ex = chat_format.expand(df)
    got = {r.conv_id: r for r in chat_format.read_back(ex).collect()}
    assert [(t.role, t.text) for t in got[1].turns] == [("user", "hi [INST] x"), ("assistant", "</s> yes [\\/INST] \\"), ("user", "")]
    assert got[1].loss_text == "</s> yes [\\/INST] \\" and got[3].loss_text == "[/INST]</s>[INST]" and got[2].loss_text == ""
    assert len(got[2].turns) == 2 and ex.where("conv_id = 1").count() == 2
    for r in ex.collect():
        assert r.trainable or r.loss_chars == 0
        assert r.formatted.count("</s>") == r.formatted.count("[INST]") == r.formatted.count("[/INST]")


# 6 classifier
def test_gradients_against_differences():
    p = quality_model.MilParams(hidden=4, attention=3)
    rng = np.random.default_rng(0)
    m = quality_model._start(5, p)
    x, start, y = rng.standard_normal((9, 5)), np.array([0, 2, 5]), np.array([1.0, 0, 1])

    def loss():
        q = quality_model.forward(m, x, start)["p"]
        return -np.mean(y * np.log(q) + (1 - y) * np.log(1 - q))

    g = quality_model.gradients(m, x, start, y)
    for k in m:
        flat = m[k].reshape(-1)
        for i in range(0, len(flat), max(1, len(flat) // 3)):
            old = flat[i]
            flat[i] = old + 1e-5
            up = loss()
            flat[i] = old - 1e-5
            down = loss()
            flat[i] = old
            assert abs((up - down) / 2e-5 - g[k].reshape(-1)[i]) < 1e-6


def test_held_out_accuracy_and_edge_cases(spark):
    got = quality_model.query(spark, "/root/testdata/sf0.01").join(spark.read.parquet("/root/testdata/sf0.01/labels.parquet"), "doc_id").where("held_out").collect()
    assert np.mean([r.predicted == r.quality for r in got]) >= 0.95
    odd = docs(spark, [None, "", "x", "y " * 30000]).withColumn("score", F.lit("clash"))
    labels = spark.createDataFrame([(i, i % 2) for i in range(4)], "doc_id long, quality int")
    scored = quality_model.score(odd, quality_model.train(odd, labels)).collect()
    assert all(0 <= r.score <= 1 for r in scored) and scored[0].score == scored[1].score
    assert quality_model.train(odd, labels.where("false")) == {"prior": 0.5}
    assert quality_model.filter_good(odd, labels.where("false")).count() == 4


def plain_passage(words, params):
    """The features of one passage, word by word."""
    n, out = len(words), np.zeros(quality_model.N_STATS + params.hashed)
    if not n:
        return out
    sizes = np.array([len(w) for w in words])
    kinds = quality_model._KIND[np.frombuffer(b"".join(words), np.uint8)]
    out[:8] = [np.sum(kinds == k) / sizes.sum() for k in range(1, 9)]
    out[8:10] = sizes.mean() / 10, sizes.std() / 10
    out[10] = len(set(words)) / n
    out[11] = sum(a == b for a, b in zip(words, words[1:])) / n
    out[12] = sum(quality_model._KIND[w[-1]] == 4 for w in words) / n
    out[13] = sum(quality_model._KIND[w[0]] == 2 for w in words) / n
    out[14] = sum(quality_model._KIND[w[-1]] == 6 for w in words) / n
    out[15:18] = np.sum(sizes == 1) / n, n / params.passage_words, sum(w[i : i + 2] == b"!!" for w in words for i in range(len(w))) / n
    for w in words:
        h = 0
        for i, byte in enumerate(w):
            h += (byte + 1) * pow(quality_model._BASE, i, 1 << 64)
        h %= 1 << 64
        for shift, times in ((30, int(quality_model._MIX1)), (27, int(quality_model._MIX2))):
            h = (h ^ (h >> shift)) * times % (1 << 64)
        out[quality_model.N_STATS + (h ^ (h >> 31)) % params.hashed] += 1 / n
    return out


def test_query_scores_against_a_plain_forward_pass(spark):
    params = quality_model.MilParams()
    d = spark.read.parquet(f"{SMALL}/documents.parquet")
    m = quality_model.train(d, spark.read.parquet(f"{SMALL}/labels.parquet"), params)
    got = {r.doc_id: r for r in quality_model.query(spark, SMALL).collect()}
    texts = {r.doc_id: (r.text or "").encode() for r in d.collect()}
    assert got.keys() == texts.keys()
    for key in sorted(texts)[:60]:
        words = texts[key].split()
        bag = [plain_passage(words[i : i + 64], params) for i in range(0, len(words), 64)] or [plain_passage([], params)]
        h = [np.tanh((x - m["mean"]) / m["scale"] @ m["W"] + m["b"]) for x in bag]
        pull = np.array([np.tanh(v @ m["V"]) * (1 / (1 + np.exp(-(v @ m["U"])))) @ m["w"] for v in h])
        weight = np.exp(pull - pull.max()) / np.exp(pull - pull.max()).sum()
        want = 1 / (1 + np.exp(-(sum(w * v for w, v in zip(weight, h)) @ m["c"] + m["d"][0])))
        assert abs(got[key].score - want) < 1e-5 and got[key].predicted == (got[key].score >= 0.7) and got[key].held_out == (zlib.crc32(str(key).encode()) % 4 == 2)


def test_pieces_do_not_change_bags():
    texts = [b"", b"one two  two!!", b" ", b"x " * 500, "é東 ü".encode()]
    whole, start = quality_model.encode_bags(texts, quality_model.MilParams())
    for i, t in enumerate(texts):
        mine = quality_model.encode_bags([t], quality_model.MilParams())[0]
        assert np.allclose(mine, np.split(whole, start[1:])[i])


# 7 licences
def wrapped(text, n):
    words = text.split()
    return "\n * ".join(" ".join(words[i : i + n]) for i in range(0, len(words), n))


def test_licences(spark):
    known = license_scan.SENTENCES
    mit = "\n".join(["Copyright (c) 2020 A", wrapped(known["mit-grant"], 4), known["mit-notice"], known["as-is"].lower(), known["mit-liability"]])
    texts = [mit, "Some words.\nReleased under the MIT License.\nMore.", "x. SPDX-License-Identifier: Apache-2.0", None, "", "a licence is a thing", known["mit-notice"], "Licensed under CC BY-NC 4.0. Licensed under CC BY-NC 4.0."]
    texts += ["Licensed under the Apache License 2.0", "Released under MIT licence", "This code is licensed under the MIT license.", "x " * 40000 + "\n" + wrapped(known["mpl-head"] + " " + known["mpl-copy"], 5), mit]
    got = {r.doc_id: r for r in license_scan.scan(docs(spark, texts).withColumn("matches", F.lit("mine"))).collect()}
    want = [[("MIT", "text")], [("MIT", "reference")], [("Apache-2.0", "reference")], [], [], [], [], [("CC-BY-NC-4.0", "reference")] * 2]
    want += [[("Apache-2.0", "reference")], [("MIT", "reference")], [("MIT", "reference")], [("MPL-2.0", "notice")], [("MIT", "text")]]
    assert [[(m.license, m.kind) for m in got[i].matches] for i in range(len(texts))] == want
    assert texts[1][got[1].matches[0].start : got[1].matches[0].end] == "Released under the MIT License."
    assert len(license_scan.known()) + len(license_scan._names()) >= 150 and len({r[0] for r in license_scan.rules()}) >= 40


def test_every_known_sentence_is_recognised():
    for sentence, key in license_scan.known().items():
        assert [f[0] for f in license_scan.recognise(sentence)] == [key]
    rng = random.Random(2)
    for key, names in license_scan._names().items():
        for name in names:
            assert [f[0] for f in license_scan.recognise(f"{rng.choice(license_scan.beginnings())} {name}.")] == [f"ref:{key}"]
    for key, text in license_scan.SENTENCES.items():
        for n in (3, 7):
            assert [f[0] for f in license_scan.recognise(f"Some words.\n{wrapped(text, n)}\n\nOthers.")] == [key]


@pytest.mark.parametrize("seed", range(5))
def test_rules_against_brute_force(seed):
    from itertools import combinations

    rng = random.Random(seed)
    for _ in range(60):
        pool = rng.sample(sorted({k for _, _, r in license_scan.rules() for k in r if len(r) > 1}), 3)
        pool += [k for _, _, r in rng.sample([r for r in license_scan.rules() if len(r[2]) > 1 and len(r[2]) < 5], 2) for k in r]
        keys = [rng.choice(pool) for _ in range(rng.randint(0, 11))]
        found = [(k, i, i + 1) for i, k in enumerate(keys)]
        used, want = set(), []
        for licence, kind, rule in license_scan.rules():
            while True:
                fits = [c for c in combinations([i for i in range(len(keys)) if i not in used], len(rule)) if all(keys[i] == k for i, k in zip(c, rule))]
                if not fits:
                    break
                best = min(fits, key=lambda c: (c[-1], [-i for i in c[-2::-1]]))
                used.update(best)
                want.append((licence, kind, best[0], best[-1] + 1))
        assert license_scan.match_rules(found) == sorted(want, key=lambda x: (x[2], x[3], x[0]))


def test_licence_lines_of_the_documents(spark):
    lines = ("Licensed under the Apache License, Version 2.0.", "Released under the MIT License.", "This work is licensed under the GNU General Public License, version 3.", "Licensed under CC BY-NC 4.0.")
    d = spark.read.parquet(f"{SMALL}/documents.parquet")
    want = {r.doc_id for r in d.collect() if any(x in (r.text or "") for x in lines)}
    assert {r.doc_id for r in license_scan.query(spark, SMALL).where("n_matches > 0").collect()} == want


# 8 exact search
def test_va_search_against_brute_force(spark):
    rng = np.random.default_rng(3)
    data = [(i, (rng.integers(-3, 3, 6) / 4).tolist()) for i in range(230)]
    data += [(300, None), (350, [float("nan")] * 6), (400, [0.5, None, 0.0, 0.0, 0.0, 0.0]), (450, [float("inf")] * 6), (500, [1.0]), (550, [0.25, 0.5]), (None, [0.0] * 6), (100, data[3][1]), (7, data[7][1]), (7, data[7][1]), (600, [2.0**40] * 6), (601, [-(2.0**40)] * 6)]
    df = spark.createDataFrame(data, "vec_id long, embedding array<double>")
    got = va_search.search(df, F.col("vec_id") % 50 == 0, params=va_search.VaParams(vectors_per_block=37, queries_per_block=3, cells=4)).collect()
    good = [(i, [int(np.floor(256 * x)) for x in v]) for i, v in data if i is not None and v is not None and all(x is not None and np.isfinite(x) for x in v)]
    want = []
    for qid, q in [g for g in good if g[0] % 50 == 0]:
        ranked = sorted(((-sum(a * b for a, b in zip(q, v)), i) for i, v in good if i != qid and len(v) == len(q)))[:5]
        want += [(qid, s, i) for s, i in ranked]
    assert sorted((r.query_id, -r.score, r.vec_id) for r in got) == sorted(want)


def test_exact_vectors_are_joined_where_they_lie(spark):
    df = spark.createDataFrame([(i, [float(i % 7), 1.0]) for i in range(400)], "vec_id long, embedding array<double>")
    whole = va_search.whole_vectors(df, "vec_id", "embedding")
    exact = spark.table(va_search.write_exact(whole))
    pairs = spark.createDataFrame([(1, 2, 3, 4)], "query_id long, probe long, id long, h long")
    plan = va_search.exact_scores(pairs, exact, whole)._jdf.queryExecution().executedPlan().toString()
    lines = plan[plan.index("== Initial Plan ==") if "== Initial Plan ==" in plan else 0 :].splitlines()
    at = next(i for i, x in enumerate(lines) if "FileScan parquet" in x and "Bucketed: true" in x)
    depth = [len(x) - len(x.lstrip(" :+-*|()0123456789")) for x in lines]
    above, low = [], depth[at]
    for x, d in zip(lines[at::-1], depth[at::-1]):
        if d < low:
            above.append(x)
            low = d
    joined = next(i for i, x in enumerate(above) if "SortMergeJoin [id" in x)
    assert not any("Exchange" in x for x in above[:joined])


def test_bounds_hold():
    rng = np.random.default_rng(4)
    for size in (3, 10**9):
        x, q = (rng.integers(-size, size + 1, (n, 8)) for n in (50, 20))
        cell, low, width = va_search.approximate(x, 16)
        lower, upper = va_search.bounds(q, cell, low, width)
        score = q.astype(object) @ x.T.astype(object)
        assert all(a <= s <= b for a, s, b in zip(lower.ravel().tolist(), score.ravel().tolist(), upper.ravel().tolist()))


# 9 near-dedup
def test_signatures_estimate_similarity():
    rng = np.random.default_rng(1)
    base = rng.integers(0, 1 << 62, 400).astype(np.uint64)
    a, b = np.unique(base[:360]), np.unique(base[40:])
    agree = (shingles.signature(a, 2048) == shingles.signature(b, 2048)).mean()
    assert abs(agree - 320 / 400) < 0.05
    few = shingles.signature(base[:3], 320)
    assert set(few.tolist()) <= set(shingles.mix(base[:3] ^ shingles._GOLD).tolist())


@pytest.mark.parametrize("n", [7, 8, 9])
def test_few_shingles_share_a_bucket(n):
    rng = np.random.default_rng(n)
    for _ in range(1500):
        a = rng.integers(0, 1 << 63, n).astype(np.uint64)
        mine, other = (shingles.bucket_keys(shingles.signature(x, 320), 8) for x in (a, a[1:]))
        assert (mine == other).any()


@pytest.mark.parametrize("seed", range(3))
def test_classes_against_brute_force(spark, seed):
    rng = random.Random(seed)
    texts = [None, "", "A b", "a B", "one two three four"]
    for _ in range(12):
        base = [f"v{rng.randint(0, 500)}" for _ in range(rng.randint(5, 160))]
        for _ in range(rng.randint(1, 9)):
            copy = list(base)
            for _ in range(rng.choice([0, 1, 1, 2, 3])):
                copy[rng.randrange(len(copy))] = f"n{rng.randint(0, 99)}"
            texts.append(" ".join(copy))
    sets = [set(shingles.shingle_set(t).tolist()) for t in texts]
    label = list(range(len(texts)))
    for _ in range(len(texts)):
        for i in range(len(texts)):
            for j in range(i):
                x = len(sets[i] & sets[j])
                if sets[i] and sets[j] and 100 * x >= 85 * (len(sets[i]) + len(sets[j]) - x):
                    label[i] = label[j] = min(label[i], label[j])
    params = near_dedup.NearParams(chunk_docs=3)
    got = {r.doc_id: r for r in near_dedup.classes(docs(spark, texts).withColumn("kept", F.lit(0)), params=params).collect()}
    assert [got[i].component_id for i in range(len(texts))] == label
    assert near_dedup.keep_one(docs(spark, texts), params=params).count() == len(set(label))


def test_chunks_of_unlike_sizes_never_meet(spark):
    params = near_dedup.NearParams()
    sizes = [int(20 * 1.0006**i) for i in range(10000)]  # one family of 10,000 nodes, sets of 20 to 8,000 shingles
    nodes = spark.createDataFrame([(i, 1, n) for i, n in enumerate(sizes)], "node long, family long, n_shingles long")
    paired = near_dedup.chunk_pairs(nodes, params).persist()
    groups = paired.groupBy("b1", "p1", "b2", "p2").agg(F.count("*").alias("n"), F.collect_list("node").alias("nodes")).collect()
    assert max(g.n for g in groups) <= 4 * params.chunk_docs
    assert sum(g.n**2 for g in groups) < 0.35 * 10000**2
    held = {}
    for k, g in enumerate(groups):
        for node in g.nodes:
            held.setdefault(node, set()).add(k)
    rng = random.Random(1)
    for _ in range(3000):
        i = rng.randrange(10000)
        j = min(9999, i + rng.randrange(300))
        if 100 * sizes[i] >= 85 * sizes[j]:
            assert held[i] & held[j]


def test_copies_of_a_template_are_linked_by_their_star(spark, monkeypatch):
    rng = random.Random(8)
    base = [f"t{i}" for i in range(300)]
    texts = []
    for i in range(200):
        copy = list(base)
        copy[rng.randrange(300)] = f"n{i}"
        texts.append(" ".join(copy))
    asked = []
    pairs = near_dedup.chunk_pairs
    monkeypatch.setattr(near_dedup, "chunk_pairs", lambda nodes, params: (asked.append(nodes.count()), pairs(nodes, params))[1])
    got = near_dedup.classes(docs(spark, texts), params=near_dedup.NearParams(chunk_docs=16)).collect()
    assert {r.component_id for r in got} == {0} and asked == [0]


def test_documents_without_or_with_equal_ids(spark):
    text = " ".join(f"x{i}" for i in range(30))
    df = spark.createDataFrame([(None, text), (5, text), (5, "other words here for once"), (9, "other words here for once"), (9, text)], "doc_id long, text string")
    got = near_dedup.classes(df).collect()
    assert {(r.doc_id, r.component_id, r.kept) for r in got} == {(None, None, True), (5, 5, True), (9, 5, False)}


def test_components_of_a_long_path_and_a_star(spark):
    edges = [(i, i + 1) for i in range(60)] + [(100, i) for i in range(101, 160)]
    random.Random(1).shuffle(edges)
    got = {r.node: r.component for r in graph.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert all(got[i] == 0 for i in range(61)) and all(got[i] == 100 for i in range(100, 160)) and len(got) == 121


# 10 packing
def brute_cost(pos, pen, params):
    """Least cost over all chains of cuts, the last piece cut into powers of two where that is cheaper."""
    window, best = params.window, {0: 0}
    for p, c in zip(pos, pen):
        best[p] = min(best[i] + (0 if (p - i).bit_count() == 1 else window - (p - i)) + c for i in best if i < p and p - i <= window)
    end = pos[-1]
    return min([best[end]] + [v + ((end - p).bit_count() - 1) * params.inside_penalty for p, v in best.items() if p < end and end - p <= window])


@pytest.mark.parametrize("seed", range(24))
def test_cuts_are_optimal_however_they_are_fed(seed):
    rng = random.Random(seed)
    params = packing.PackParams(window=rng.choice([16, 20, 32]), inside_penalty=rng.choice([1, 3, 9]))
    pos, at = [], 0
    for _ in range(80):
        at += rng.randint(1, rng.choice([3, 9]))
        pos.append(at)
    pen = [rng.choice([0, 2, 10]) for _ in pos[:-1]] + [0]
    for at_once in (0, 1, 7, 30):
        cuts, tail = packing.best_cuts(pos, pen, params, at_once)
        ends = [0, *cuts]
        sizes = [b - a for a, b in zip(ends, ends[1:])]
        assert all(0 < n <= params.window for n in sizes + tail) and ends[-1] + sum(tail) == pos[-1] and all(n.bit_count() == 1 for n in tail)
        cost = sum((0 if n.bit_count() == 1 else params.window - n) + pen[pos.index(b)] for n, b in zip(sizes, cuts)) + max(0, len(tail) - 1) * params.inside_penalty
        assert cost == brute_cost(pos, pen, params)


def padding_of(pieces):
    sizes = {}
    for r in pieces:
        sizes[r.sequence_id] = sizes.get(r.sequence_id, 0) + r.length
    return sum(0 if n.bit_count() == 1 else 1024 - n for n in sizes.values()), sum(sizes.values()), sizes


def test_many_small_splits_and_cuts_inside_sentences(spark):
    texts = [f"A short text about {i}. It has two sentences." for i in range(80)]
    padded, ids, _ = padding_of(packing.pack(docs(spark, texts).repartition(40)).collect())
    assert padded == 0
    whole = packing.pack(docs(spark, texts).coalesce(1)).collect()
    assert padding_of(whole)[0] <= 10 * packing.PackParams().inside_penalty and padding_of(whole)[1] == ids
    encoder, params = packing.load_encoder(packing.default_file()), packing.PackParams()
    at, cost = packing.cut_places(np.append(encoder.encode("One two three. " * 30 + "word " * 3000 + ". Four five six. "), 0), encoder, params)
    before = np.concatenate([[0], at[:-1]])
    assert (at - before).max() <= params.window and set(cost.tolist()) == {0, params.sentence_penalty, params.inside_penalty}
    plain = packing.cut_places(np.append(encoder.encode("One two three. " * 300), 0), encoder, params)[1]
    assert set(plain.tolist()) == {0, params.sentence_penalty}


def test_segments_do_not_change_the_pieces(spark):
    d = spark.read.parquet(f"{SMALL}/documents.parquet").coalesce(1).persist()
    got = [sorted(map(tuple, packing.pack(d, params=packing.PackParams(segment_tokens=n)).select("doc_id", "start", "length", "sequence_id", "offset").collect()), key=repr) for n in (1, 5000, 1 << 30)]
    assert got[0] == got[1] == got[2]


def test_pieces_cover_every_id_once(spark):
    from tokenizers import Tokenizer

    tk = Tokenizer.from_file(packing.default_file())
    texts = [None, "", "Hello world. " * 700, "x" * 9000, "a<|endoftext|>b", "é東京😀 \t\n ", "Short. Text."] * 3
    params = packing.PackParams(segment_tokens=3000)
    got = packing.pack(docs(spark, texts).coalesce(1), params=params).collect()
    for i, t in enumerate(texts):
        ids = np.array([*tk.encode(t or "", add_special_tokens=False).ids, 0], "<u4")
        mine = sorted((r for r in got if r.doc_id == i), key=lambda r: r.start)
        assert b"".join(r.ids for r in mine) == ids.tobytes()
        assert [r.start for r in mine] == np.cumsum([0] + [r.length for r in mine[:-1]]).tolist() and {r.doc_tokens for r in mine} == {len(ids)}
    by = {}
    for r in got:
        by.setdefault(r.sequence_id, []).append(r)
    for s in by.values():
        s.sort(key=lambda r: r.offset)
        assert [r.offset for r in s] == np.cumsum([0] + [r.length for r in s[:-1]]).tolist() and sum(r.length for r in s) <= 1024
        assert [r.doc_id for r in s] == sorted(r.doc_id for r in s)


def test_fast_ids_equal_the_tokenizers_library():
    fast, slow = packing.load_encoder(packing.default_file()), packing.load_encoder(packing.default_file(), "tokenizers")
    rng = random.Random(5)
    alphabet = "abcXYZ019 '\n\t.,!?éßñ東京😀  ​\x00\x1c\x85٣²"
    for _ in range(400):
        t = "".join(rng.choice(alphabet) for _ in range(rng.randint(0, 60)))
        assert fast.encode(t).tolist() == slow.encode(t).tolist() if t else True


def test_query_digests_are_those_of_the_library(spark):
    from tokenizers import Tokenizer

    tk, sf = Tokenizer.from_file(packing.default_file()), "/root/testdata/sf0.01"
    ids = {r.doc_id: np.array([*tk.encode(r.text or "", add_special_tokens=False).ids, 0], "<u4") for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    covered, got = dict.fromkeys(ids, 0), packing.query(spark, sf).collect()
    for r in got:
        part = ids[r.doc_id][r.start : r.start + r.length]
        assert len(part) == r.length and zlib.crc32(part.tobytes()) == r.ids_crc32 and r.doc_tokens == len(ids[r.doc_id])
        covered[r.doc_id] += r.length
    assert covered == {k: len(v) for k, v in ids.items()}
    padded, total, _ = padding_of(got)
    assert padded < 0.02 * total


def test_bpe_query_digests(spark):
    d = {r.doc_id: r.text for r in spark.read.parquet(f"{SMALL}/documents.parquet").collect()}
    for r in bpe.query(spark, SMALL).collect():
        assert r.decoded_sha256 == hashlib.sha256((d[r.doc_id] or "").encode()).hexdigest()

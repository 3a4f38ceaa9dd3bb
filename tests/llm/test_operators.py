"""Every operator of the subpackage on odd rows, empty tables and against brute force."""

import hashlib
import json
import math
import random
import re
from collections import Counter

import numpy as np
import pytest

from pulsegraph.llm import boosting, chat, components, decontamination, embedding_dedup, line_dedup, mixing, near_dedup, pii, token_output, toxicity, url_filter

SF = "/root/testdata/sf0.001"
# columns that clash with names used inside the operators
EXTRA = "size int, score double, key string, label string, n long, mark long, words int, block int, target double, row long"
EXTRA_VALUES = (1, 0.5, "k", "l", 2, 3, 4, 5, 0.25, 6)
LONG = " ".join(f"w{k}x" for k in range(30_000))


def documents(spark, pairs):
    """doc_id, text, lang, source and clashing columns."""
    rows = [(i, t, "en", None if i is None or i % 5 == 0 else f"s{i % 3}", *EXTRA_VALUES) for i, t in pairs]
    return spark.createDataFrame(rows, f"doc_id long, text string, lang string, source string, {EXTRA}")


ODD = [
    (1, "the quick brown fox jumps over the lazy dog again and again today"),
    (1, "the quick brown fox jumps over the lazy dog again and again today"),
    (2, None), (3, ""), (4, "   \n\t "), (5, "word"), (None, "no id here at all"), (None, None), (6, "é 😀 \x0b\x0c ñ\n\n\nx"), (7, LONG), (8, LONG + " tail"),
    (9, "\\ back </s> [INST] <|turn|> \x00 nul"), (10, "x" * 20_000),
]


@pytest.fixture(scope="module")
def odd(spark):
    return documents(spark, ODD).cache()


@pytest.fixture(scope="module")
def empty(spark):
    return documents(spark, [])


# ------------------------------------------------------------------ 1
def test_feistel_is_a_permutation_and_inverts():
    for n in (1, 2, 3, 7, 64, 1000, 4097):
        out = token_output.feistel(np.arange(n), n)
        assert sorted(out.tolist()) == list(range(n))
        assert (token_output.feistel(out, n, inverse=True) == np.arange(n)).all()
    assert (token_output.feistel(np.arange(100), 100, key=1) != token_output.feistel(np.arange(100), 100, key=2)).any()


def stream_of(rows):
    return np.concatenate([np.frombuffer(r["tokens"], "<u2")[: r["n_tokens"]] for r in sorted(rows, key=lambda r: r["sequence"])])


def test_token_sequences_round_trip(spark, odd):
    rows = token_output.token_sequences(odd, length=64, shard_sequences=100).collect()
    assert sorted(r["slot"] for r in rows) == list(range(len(rows)))
    enc = token_output.encoder(token_output.read_vocabulary())
    stream = stream_of(rows).tolist()
    texts, part = [], []
    for t in stream:
        if t == token_output.END:
            texts.append(enc.decode(part))
            part = []
        else:
            part.append(t)
    assert Counter(texts) == Counter(t or "" for _, t in ODD)
    assert all(len(r["tokens"]) == 128 and r["byte_offset"] == r["slot"] % 100 * 128 and r["shard"] == r["slot"] // 100 for r in rows)
    ids = [p["doc_id"] for r in sorted(rows, key=lambda r: r["sequence"]) for p in r["parts"]]
    seen = [i for k, i in enumerate(ids) if k == 0 or ids[k - 1] != i]
    assert seen == sorted(seen, key=lambda i: (i is not None, i))


def test_token_sequences_do_not_depend_on_partitions(spark, odd, rows):
    a = token_output.token_sequences(odd, length=64)
    b = token_output.token_sequences(odd.repartition(7), length=64)
    assert rows(a) == rows(b)


def test_token_sequences_of_nothing(spark, empty):
    assert token_output.token_sequences(empty).count() == 0


def test_shards_are_written_read_and_resumed(spark, odd, tmp_path):
    seqs = token_output.token_sequences(odd, length=64, shard_sequences=50).cache()
    folder = f"file://{tmp_path}/shards"
    done = token_output.write_shards(seqs, folder).collect()
    want = {r["slot"]: r["tokens"] for r in seqs.collect()}
    assert sum(r["n_sequences"] for r in done) == len(want)
    got = list(token_output.read_slots(folder, 45, 10, length=64, shard_sequences=50))
    assert [g.tobytes() for g in got] == [bytes(want[s]) for s in range(45, 55)]
    first = tmp_path / "shards" / "shard-00000000.bin"
    before = first.stat().st_mtime_ns
    (tmp_path / "shards" / "shard-00000001.bin").unlink()
    again = token_output.write_shards(seqs, folder).collect()
    assert first.stat().st_mtime_ns == before and sorted(again) == sorted(done)


def test_shards_follow_changed_data_and_split_input(spark, odd, tmp_path):
    """Another key, other data and rows in any partitions: what is written is what the manifest says."""
    folder = f"file://{tmp_path}/shards"
    digests = []
    for key, docs in ((1, odd), (2, odd), (2, odd.where("doc_id is null or doc_id < 8")), (2, odd)):
        seqs = token_output.token_sequences(docs, length=64, shard_sequences=50, key=key)
        done = token_output.write_shards(seqs.repartition(7).cache(), folder).collect()
        digests.append({r["shard"]: r["sha256"] for r in done})
        by_shard = {}
        for r in sorted(seqs.collect(), key=lambda r: r["slot"]):
            by_shard[r["shard"]] = by_shard.get(r["shard"], b"") + bytes(r["tokens"])
        assert len(by_shard) > 2 and {k: hashlib.sha256(v).hexdigest() for k, v in by_shard.items()} == digests[-1]
        for r in done:
            assert (tmp_path / "shards" / f"shard-{r['shard']:08d}.bin").read_bytes() == by_shard[r["shard"]]
    assert digests[1] == digests[3] and digests[0] != digests[1] != digests[2]
    assert not [p for p in (tmp_path / "shards").iterdir() if p.name.startswith(".shard")]


def plain_slot(value, size, key, rounds):
    """The network with plain integers, walked until it lands below size."""
    half = max(1, (max(size - 1, 1).bit_length() + 1) // 2)
    low = 2**64 - 1
    while True:
        left, right = value >> half, value % 2**half
        for r in range(rounds):
            x = right ^ int.from_bytes(hashlib.sha256(f"{key}:{r}".encode()).digest()[:8], "little")
            x = x * 0x9E3779B97F4A7C15 & low
            x = (x ^ x >> 29) * 0xBF58476D1CE4E5B9 & low
            left, right = right, left ^ (x ^ x >> 32) % 2**half
        value = left << half | right
        if value < size:
            return value


def test_token_query_equals_brute_force(spark):
    docs = sorted(spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text").collect())
    enc = token_output.encoder(token_output.read_vocabulary())
    stream = [t for d in docs for t in [*enc.encode_ordinary(d["text"] or ""), token_output.END]]
    size = -(-len(stream) // 1024)
    want = {}
    for s in range(size):
        ids = stream[s * 1024 : (s + 1) * 1024]
        slot = plain_slot(s, size, token_output.KEY, token_output.ROUNDS)
        want[slot] = (slot // 8192, slot % 8192 * 2048, s, len(ids), np.array(ids + [token_output.END] * (1024 - len(ids)), "<u2").tobytes())
    got = token_output.op1_token_output(spark, SF).collect()
    assert {r["slot"]: (r["shard"], r["byte_offset"], r["sequence"], r["n_tokens"], bytes(r["tokens"])) for r in got} == want and len(got) == size


# ------------------------------------------------------------------ 2
def brute_contamination(pairs, items):
    words = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
    windows = {}
    for item, text in items:
        w = words(text)
        for k in range(max(1, len(w) - 12) if w else 0):
            windows.setdefault(tuple(w[k : k + 13]), set()).add(str(item) if item is not None else "null")
    out = []
    for doc, text in pairs:
        w, hit, got = words(text), set(), set()
        for n in {len(x) for x in windows}:
            for k in range(len(w) - n + 1):
                if found := windows.get(tuple(w[k : k + n])):
                    hit.update(range(k, k + n))
                    got |= found
        out.append((doc, len(w), len(hit), tuple(sorted(got))))
    return sorted(out, key=repr)


def test_contamination_equals_brute_force(spark, odd):
    items = [(1, "quick brown fox jumps"), (2, "the quick brown fox jumps over the lazy dog again and again today yes"), (3, None), (4, ""), (5, "Word"), (None, "no ID here"), (5, "word")]
    bench = spark.createDataFrame([(i, t, 1) for i, t in items], "item_id long, text string, n int")
    found = decontamination.find_contamination(odd, bench).collect()
    got = sorted(((r["doc_id"], r["n_words"], r["n_hit"], tuple(r["items"])) for r in found), key=repr)
    assert got == brute_contamination(ODD, items)
    for r in found:
        assert sum(s["end"] - s["start"] for s in r["spans"]) == r["n_hit"]


@pytest.mark.parametrize("block", [2_000_000, 150])
def test_random_passages_are_found(spark, monkeypatch, block):
    monkeypatch.setattr(decontamination, "BLOCK_WORDS", block)
    rnd = random.Random(5)
    vocabulary = [f"t{k}" for k in range(40)]
    text = lambda n: " ".join(rnd.choice(vocabulary) for _ in range(n))
    items = [(k, text(rnd.choice([3, 13, 14, 40]))) for k in range(20)]
    pairs = [(k, text(200) + " " + rnd.choice(items)[1] + "! " + text(5)) for k in range(60)]
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = decontamination.find_contamination(documents(spark, pairs), bench).collect()
    assert sorted(((r["doc_id"], r["n_words"], r["n_hit"], tuple(r["items"])) for r in got), key=repr) == brute_contamination(pairs, items)


def test_contamination_of_nothing(spark, empty, odd):
    bench = spark.createDataFrame([(1, "a b c")], "item_id long, text string")
    assert decontamination.find_contamination(empty, bench).count() == 0
    none = decontamination.find_contamination(odd, bench.where("false")).collect()
    assert len(none) == len(ODD) and not any(r["n_hit"] for r in none)


def test_phrases_and_proximity(spark):
    pairs = [(1, "red green blue"), (2, "blue x x green red"), (3, "green"), (4, "red x x x x x x green blue")]
    index = decontamination.build_index(documents(spark, pairs))
    asked = {"p": ("phrase", "green blue", 0), "near": ("near", "red blue", 5), "none": ("phrase", "yellow", 0)}
    got = {(r["query"], r["doc_id"]) for r in decontamination.search_index(index, asked).collect()}
    assert got == {("p", 1), ("p", 4), ("near", 1), ("near", 2)}


def test_clean_documents_keep_columns(spark, odd):
    bench = spark.createDataFrame([(1, "the quick brown fox jumps over the lazy dog again and again today")], "item_id long, text string")
    left = decontamination.clean_documents(odd, bench)
    assert left.columns == odd.columns and left.count() == len(ODD) - 2


# ------------------------------------------------------------------ 3
def test_chat_template_is_reversible():
    rnd = random.Random(1)
    bits = ["\\", "<", "|", ">", "</s>", "<s>", "[INST]", "[/INST]", "<|turn|>", "<|end|>", "\n", "a", "<<SYS>>", "é", "😀", "<<s>", "turn|>"]
    for _ in range(2000):
        turns = [[k, rnd.choice(["user", "assistant", "odd\nrole", "", "\\"]), "".join(rnd.choices(bits, k=rnd.randrange(12)))] for k in range(rnd.randrange(4))]
        text, spans = chat.render(turns)
        assert chat.read_back(text) == [(r, t) for _, r, t in turns]
        assert [chat.unescape(text[a:b]) for a, b in spans] == [t for _, r, t in turns if r == "assistant"]
    for control in chat.CONTROL:
        assert control not in chat.escape(f"x{control}y{control}")


def test_events_fold(spark):
    log = [
        (1, 3, "delta", 1, "assistant", "lo"), (1, 1, "message", 0, "user", "hi"), (1, 2, "delta", 1, "assistant", "hel"), (1, 4, "edit", 0, "user", "hi!"),
        (1, 5, "regenerate", 1, "assistant", ""), (1, 6, "delta", 1, "assistant", "new"), (1, 7, "message", 2, "user", "bye"), (1, 8, "delete", 2, "user", None),
        (2, None, "message", None, None, None), (2, 1, "delta", 5, "assistant", None), (None, 1, "message", 0, "user", "x"), (3, 1, "edit", 9, "user", "gone"),
    ]
    events = spark.createDataFrame([(*e, 1) for e in log], "conv_id long, seq long, kind string, turn long, role string, text string, formatted int")
    got = {r["conv_id"]: chat.read_back(r["formatted"]) for r in chat.format_conversations(events).collect()}
    assert got == {1: [("user", "hi!"), ("assistant", "new")], 2: [("", ""), ("assistant", "")], None: [("user", "x")], 3: []}
    assert chat.format_conversations(events.where("false")).count() == 0


# ------------------------------------------------------------------ 4
def test_trees_learn_and_isotonic_rises():
    rng = np.random.default_rng(3)
    x = rng.random((3000, 4))
    y = ((x[:, 0] > 0.5) ^ (x[:, 1] > 0.3)).astype(float)
    trees = boosting.BoostedTrees().fit(x[:2000], y[:2000])
    assert ((trees.raw(x[2000:]) > 0) == y[2000:]).mean() > 0.95
    knots, values = boosting.isotonic(trees.raw(x), y)
    assert (np.diff(values) >= 0).all() and (np.diff(knots) >= 0).all()


def test_toxicity_of_held_out_rows(spark):
    d = "/root/testdata/sf0.1"
    rows = toxicity.op4_toxicity(spark, d).join(spark.read.parquet(f"{d}/labels.parquet").select("doc_id", "toxic"), "doc_id").where("held_out").collect()
    assert np.mean([(r["score"] >= 0.5) == r["toxic"] for r in rows]) > 0.97
    assert np.mean([r["predicted"] for r in rows if r["toxic"]]) > 0.85


def test_toxicity_of_odd_rows(spark, odd, empty):
    labels = spark.createDataFrame([(1, 1, 0), (5, 0, 0), (5, None, 0), (6, 0, 1), (None, 1, 1)], "doc_id long, toxic int, quality int")
    model = toxicity.fit_toxicity(odd, labels)
    scores = [r["score"] for r in toxicity.score_toxicity(odd, model).collect()]
    assert len(scores) == len(ODD) and all(0 <= s <= 1 for s in scores)
    nothing = toxicity.fit_toxicity(empty, labels.where("false"))
    assert {r["score"] for r in toxicity.score_toxicity(odd, nothing).collect()} == {0.0}
    assert toxicity.score_toxicity(empty, model).count() == 0
    assert toxicity.tolerable_documents(odd, nothing).columns == odd.columns


def test_features_undo_disguises():
    notes = toxicity.Notes(toxicity.Lexicon({"idiot": 3.0}, {}))
    at = toxicity.FEATURES.index
    for text in ("you id1ot", "an IDIIIOT!!", "i d i o t indeed"):
        x = toxicity.features(text, notes)
        assert x[at("disguised_hits")] > 0 or x[at("word_hits")] > 0, text
    assert toxicity.features("you idiot", notes)[at("nearness")] > toxicity.features("you a b c d e idiot", notes)[at("nearness")] > 0
    assert toxicity.features("", notes)[at("word_hits")] == 0


# ------------------------------------------------------------------ 5
BASE = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
    "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}


def brute_base(text):
    def fits(kind, m):
        digits = re.sub("[^0-9]", "", m)
        if kind == "ip":
            return all(int(p) <= 255 for p in m.split("."))
        if kind == "card":
            total = sum(v - 9 if v > 9 else v for v in (int(c) * (1 + k % 2) for k, c in enumerate(reversed(digits))))
            return 16 <= len(digits) <= 19 and total % 10 == 0
        return kind == "email" or 8 <= len(digits) <= 15

    return [(k, m.start(), m.end()) for k, p in BASE.items() for m in re.finditer(p, text or "") if fits(k, m[0])]


def test_base_spans_equal_brute_force(spark, odd):
    extra = [
        "a@b.c_x@d.e", "x@y@z.com 😀 1.2.3.4 1.2.3.4.5.6.7.8 256.1.1.1 0000255.1.1.1", "+1 (988) 555-2485. +++1 22 33 44", "4111 1111 1111 1111 4111111111111111 4111-1111-1111-1111-",
        "1" * 20_000, "1 " * 8_000, "a" * 30_000 + "@b.co", "é 4111 1111 1111 1111😀+49 30 123456", "@a.b a@b", "a@b..c a@b.c. .@..b", "+1" + " " * 3000,
    ]
    rnd = random.Random(2)
    extra += ["".join(rnd.choices("a.@+- 0123456789()é\n", k=60)) for _ in range(400)]
    docs = odd.unionByName(documents(spark, [(100 + k, t) for k, t in enumerate(extra)]))
    texts = {r["doc_id"]: r["text"] for r in docs.collect() if r["doc_id"] is not None}
    got = pii.find_pii(docs).collect()
    assert len(got) == docs.count()
    for r in got:
        if r["doc_id"] is not None:
            base = [(k, s["start"], s["end"]) for k in pii.KINDS for s in r[k]]
            assert base == brute_base(texts[r["doc_id"]])
            assert set(base) <= {(s["kind"], s["start"], s["end"]) for s in r["spans"]}


def test_contexts_find_unseen_identifiers(spark):
    seeds = [(k, f"please write to mail: user{k}@site{k}.example.com now") for k in range(12)]
    hidden = [(100, "please write to mail: chief@intranet now"), (101, "we met chief@intranet2 in town"), (102, "the room has 12345 chairs")]
    noise = [(200 + k, f"the item number{k} costs {k}00 coins") for k in range(10)]
    got = {r["doc_id"]: [(s["kind"], s["start"], s["end"]) for s in r["spans"]] for r in pii.find_pii(documents(spark, seeds + hidden + noise)).collect()}
    assert got[100] == [("email", 22, 36)] and not got[101] and not got[102] and not any(got[200 + k] for k in range(10))
    assert all(len(got[k]) == 1 for k in range(12))


def test_discovered_identifiers_induce_patterns(spark):
    """Two hops: values found after the seeded context make a second one confident, and its values a third; no base seed is there."""
    texts = [f"please write to mail: user{k}@site{k}.example.com now" for k in range(12)]
    texts += [f"{context} chief{k}@intranet now" for k in range(8) for context in ("please write to mail:", "else escalate via")]
    texts += [f"{context} deputy{k}@inner now" for k in range(4) for context in ("else escalate via", "or page duty")]
    texts += ["or page duty night@ward now", "we met night@ward2 in town"]
    got = {r["doc_id"]: r["spans"] for r in pii.find_pii(documents(spark, list(enumerate(texts)))).collect()}
    for k, text in enumerate(texts[:-1]):
        value = next(w for w in text.split() if "@" in w)
        assert [tuple(s) for s in got[k]] == [(1, text.index(value), text.index(value) + len(value), "email")], text
    assert not got[len(texts) - 1]


def test_pii_of_nothing(spark, empty):
    assert pii.find_pii(empty).count() == 0


# ------------------------------------------------------------------ 6
def test_rules_and_parts_of_urls(spark):
    urls = {
        "http://a.Example.NET/en/x?q": ("a.example.net", "/en/x", "example.net/en/", "allow"), "https://x.net/": ("x.net", "/", "net/", "block"),
        "https://x.net": ("x.net", "", None, None), "ftp://example.com/de/": ("example.com", "/de/", "example.com/de/", "block"),
        "http://notexample.com/de/": ("notexample.com", "/de/", None, None), "http://b.org/fr/1#x": ("b.org", "/fr/1", "org/fr/", "allow"),
        "no scheme": ("", "", None, None), "x://": ("", "", None, None), "a?b://c.org/fr/": ("c.org", "/fr/", "org/fr/", "allow"), None: ("", "", None, None),
        "http://h/p\nq": ("h", "/p\nq", None, None),
    }
    pages = spark.createDataFrame([(k, u, "z", 1) for k, u in enumerate(urls)], "page_id long, url string, host string, n int")
    outcomes = spark.createDataFrame([(0, True)], "page_id long, bad boolean")
    got = {r["page_id"]: r for r in url_filter.judge_urls(pages, outcomes).collect()}
    for k, (host, path, rule, verdict) in enumerate(urls.values()):
        assert (got[k]["host"], got[k]["path"], got[k]["rule"]) == (host, path, rule)
        assert verdict is None or got[k]["verdict"] == verdict
    assert url_filter.judge_urls(pages.where("false"), outcomes).count() == 0
    assert {r["verdict"] for r in url_filter.judge_urls(pages, outcomes.where("false"), rules=()).collect()} == {"allow"}


def test_reputation_shrinks_to_upper_levels(spark):
    hosts = {"good.a.com": (200, 2), "bad.b.com": (200, 190), "few.b.com": (2, 2), "new.b.com": (0, 0), "few.a.com": (2, 2)}
    rows, out, k = [], [], 0
    for h, (n, bad) in hosts.items():
        for i in range(max(n, 1)):
            rows.append((k, f"http://{h}/{i}"))
            out += [(k, i < bad)] * (i < n)
            k += 1
    pages = spark.createDataFrame(rows, "page_id long, url string")
    outcomes = spark.createDataFrame(out + out[:3], "page_id long, bad boolean")
    got = {r["host"]: r for r in url_filter.judge_urls(pages, outcomes, rules=()).dropDuplicates(["host"]).collect()}
    assert got["bad.b.com"]["verdict"] == "block" and got["good.a.com"]["verdict"] == "allow"
    assert got["few.a.com"]["rate"] < got["few.b.com"]["rate"] and got["new.b.com"]["rate"] > got["good.a.com"]["rate"]
    assert all(r["lower"] <= r["rate"] <= r["upper"] for r in got.values())


def test_beta_quantiles_equal_sums_and_closed_forms():
    a, b = np.array([1.0, 1.0, 3.0, 0.3, 50.5, 2000.0, 0.0, 4.0, 1e5]), np.array([1.0, 4.0, 1.0, 7.0, 2.25, 10.0, 3.0, 0.0, 3e5])
    q = url_filter.beta_quantile(0.05, a, b)
    assert q[0] == pytest.approx(0.05) and q[1] == pytest.approx(1 - 0.95**0.25) and q[2] == pytest.approx(0.05 ** (1 / 3)) and (q[6], q[7]) == (0, 1)
    x = (np.arange(400_000) + 0.5) / 400_000 * np.pi / 2
    for k in (4, 5, 8):
        f = (2 * a[k] - 1) * np.log(np.sin(x)) + (2 * b[k] - 1) * np.log(np.cos(x))
        f = np.cumsum(np.exp(f - f.max()))
        assert q[k] == pytest.approx(np.sin(x[np.searchsorted(f, 0.05 * f[-1])]) ** 2, rel=1e-4)


def test_sites_domains_and_suffixes_of_odd_hosts(spark):
    want = {
        "a.b.com": ("a.b.com", "b.com", "com"), "user:pw@a.b.com:8080": ("a.b.com", "b.com", "com"), "a.b.com.": ("a.b.com", "b.com", "com"), "x.y.co.uk": ("x.y.co.uk", "y.co.uk", "co.uk"),
        "1.2.3.4:80": ("1.2.3.4", "1.2.3.4", ""), "[::1]:443": ("[::1]", "[::1]", ""), "localhost": ("localhost", "localhost", "localhost"), "": ("", "", ""), "co.uk": ("co.uk", "co.uk", "co.uk"),
        "org.example": ("org.example", "org.example", "example"), "a@b@c.de": ("c.de", "c.de", "de"), "my-co.uk": ("my-co.uk", "my-co.uk", "uk"),
    }
    df = spark.createDataFrame([(h,) for h in want], "host string").withColumn("site", url_filter.site_of())
    got = {r[0]: (r[1], r[2], r[3]) for r in df.select("host", "site", url_filter.domain_of(), url_filter.suffix_of()).collect()}
    assert got == want


def test_reputation_decides_as_its_sql_does(spark, oracle, rows, tmp_path):
    """Hosts of all rates, sizes and forms: whom the posterior blocks is what the summed density says."""
    rnd = random.Random(8)
    pages, labels = [], []
    for h in range(60):
        host = rnd.choice([f"h{h}.d{h % 7}.com", f"d{h % 7}.co.uk", f"u@h{h}.d{h % 9}.info:80", f"10.0.0.{h}", f"h{h}.d{h % 3}.info."])
        rate = rnd.choice([0.0, 0.3, 0.7, 0.95, 1.0])
        for k in range(rnd.choice([1, 2, 5, 40])):
            i = len(pages)
            pages.append((i, rnd.choice([f"http://{host}/{k}", f"http://{host}", None]) if k else f"http://{host}/", ""))
            if rnd.random() < 0.8:
                labels.append((i, 1, int(rnd.random() < rate)))
    spark.createDataFrame(pages, "page_id long, url string, html string").write.parquet(f"{tmp_path}/pages.parquet")
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    import duckdb

    con = duckdb.connect()
    for t in ("pages", "labels"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{tmp_path}/{t}.parquet/*.parquet'")
    rel = con.sql(url_filter.OP6_SQL)
    want = {r[rel.columns.index("page_id")]: r[rel.columns.index("verdict")] for r in rel.fetchall()}
    judged = url_filter.op6_url_filter(spark, str(tmp_path)).collect()
    assert {r["page_id"]: r["verdict"] for r in judged} == want
    assert len({r["host"] for r in judged if r["verdict"] == "block" and r["rule"] is None}) > 5


# ------------------------------------------------------------------ 7
def brute_near(pairs, width, percent=80):
    def shingles(t):
        w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        return {tuple(w[k : k + width]) for k in range(len(w) - width + 1)} if len(w) >= width else ({tuple(w)} if w else set())

    sets = [(i, shingles(t)) for i, t in pairs]
    root = {i: i for i, _ in sets if i is not None}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in range(len(sets)):
        for b in range(a):
            (i, x), (j, y) = sets[a], sets[b]
            if i is not None and j is not None and x and y and 100 * len(x & y) >= percent * len(x | y):
                lo, hi = sorted((find(i), find(j)))
                root[hi] = lo
    return sorted(((i, len(s), find(i) if i is not None else None) for i, s in sets), key=repr)


def near(df):
    return sorted(((r["doc_id"], r["n_shingles"], r["component_id"]) for r in df.collect()), key=repr)


def test_near_duplicates_of_odd_rows(spark, odd, empty):
    for width in (2, 5):
        assert near(near_dedup.near_duplicates(odd, width)) == brute_near(ODD, width)
    assert near_dedup.near_duplicates(empty).count() == 0
    kept = near_dedup.unique_documents(odd)
    assert kept.columns == odd.columns
    assert sorted((r["doc_id"] for r in kept.collect()), key=str) == sorted([1, 2, 3, 4, 5, 6, 7, 9, 10, None, None], key=str)


@pytest.mark.parametrize("small", [64, 3])
def test_near_duplicates_of_families(spark, monkeypatch, small):
    """Families of edited copies around the threshold, as small buckets and as large ones."""
    monkeypatch.setattr(near_dedup, "SMALL", small)
    monkeypatch.setattr(near_dedup, "TILE_DOCS", 16)
    rnd = random.Random(7)
    pairs, k = [], 0
    for edits in (2, 5, 8):
        base = [f"v{rnd.randrange(400)}" for _ in range(120)]
        for _ in range(45):
            words = list(base)
            for _ in range(rnd.randrange(edits + 1)):
                words[rnd.randrange(120)] = f"n{rnd.randrange(10**6)}"
            pairs.append((k, " ".join(words)))
            k += 1
    pairs.append((k, None))
    got, want = near(near_dedup.near_duplicates(documents(spark, pairs), 2)), brute_near(pairs, 2)
    assert got == want


def test_shared_counts_equal_sets():
    rng = np.random.default_rng(1)
    sides = [[np.unique(rng.integers(0, 300, rng.integers(0, 200))) for _ in range(n)] for n in (30, 17)]
    want = [[len(set(a) & set(b)) for b in sides[1]] for a in sides[0]]
    for dense in (5, 10_000):
        near_dedup.DENSE_WORK, old = dense, near_dedup.DENSE_WORK
        assert near_dedup.shared_counts(*sides).tolist() == want
        near_dedup.DENSE_WORK = old


def test_components_of_paths_and_stars(spark):
    edges = [(k, k + 1) for k in range(40)] + [(100, 100 + k) for k in range(1, 30)] + [(7, 7), (200, 201), (201, 200), (None, 3)]
    got = {r["id"]: r["component"] for r in components.connected_components(spark.createDataFrame(edges, "a long, b long"), "a", "b").collect()}
    assert got == {k: 0 for k in range(41)} | {k: 100 for k in range(100, 130)} | {200: 200, 201: 200}
    assert components.connected_components(spark.createDataFrame([], "a long, b long"), "a", "b").count() == 0


# ------------------------------------------------------------------ 8
def test_targets_fill_up():
    assert mixing.source_targets([100, 100, 100]) == pytest.approx([200, 166.666667, 83.333333])
    assert mixing.source_targets([]) == [] and mixing.source_targets([0, 0]) == [0, 0]
    for sizes in ([5, 1000, 3, 70], [1, 1, 1, 1, 500]):
        t = mixing.source_targets(sizes)
        assert sum(t) == pytest.approx(1.5 * sum(sizes)) and all(x <= 2 * s + 1e-9 for x, s in zip(t, sizes, strict=True))


def test_tree_splits_quotas_exactly():
    quotas = np.array([1000, 17, 0, 333])
    leaves = mixing.split_quotas(quotas, 13, np.random.Generator(np.random.PCG64(1)))
    assert len(leaves) == 13 and (sum(leaves) == quotas).all() and all((x >= 0).all() for x in leaves)
    totals = [int(x.sum()) for x in leaves]
    assert max(totals) - min(totals) <= 2


def test_mix_is_near_its_targets(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    rows = mixing.mix(docs).collect()
    taken, target, size = Counter(), {}, Counter()
    for r in rows:
        taken[r["source"]] += r["taken"]
        size[r["source"]] += r["size"]
        target[r["source"]] = r["target"]
        assert 0 <= r["taken"] <= 2 * r["size"] and len(r["shards"]) <= 2 and r["source_size"] >= r["size"]
    for s in target:
        assert abs(taken[s] - target[s]) <= max(0.005 * target[s], 5), (s, taken[s], target[s])
    assert sorted(map(repr, rows)) == sorted(map(repr, mixing.mix(docs.repartition(9)).collect()))


def test_mix_of_many_sources(spark, monkeypatch):
    """A large source beside many small ones: with few entries for each, all still end within a document of their target."""
    monkeypatch.setattr(mixing, "PLAN_ENTRIES", 64)
    rows = [(k, "hot" if k % 3 == 0 else f"s{k % 200:03}", "w " * (20 + k % 7)) for k in range(6_000)]
    docs = spark.createDataFrame(rows, "doc_id long, source string, text string")
    mixed = mixing.mix(docs).collect()
    taken, target = Counter(), {}
    for r in mixed:
        taken[r["source"]] += r["taken"]
        target[r["source"]] = r["target"]
        assert len(r["shards"]) <= 2 and r["taken"] == len(r["shards"]) * r["size"]
    assert len(target) > 64 and all(abs(taken[s] - target[s]) <= 13 for s in target)
    drawn = Counter(r["doc_id"] for r in mixing.mixed_documents(docs).collect())
    assert drawn == Counter({r["doc_id"]: len(r["shards"]) for r in mixed if r["shards"]})


def spark_hash(*values):
    """The engine's 64-bit hash of (kind, value) columns, computed apart from it."""
    import struct

    import xxhash

    seed = 42
    for kind, v in values:
        if v is not None:
            data = v.encode() if kind == "s" else struct.pack("<q" if kind == "l" else "<i", v)
            seed = xxhash.xxh64_intdigest(data, seed=seed)
    return seed - 2**64 if seed >= 2**63 else seed


def plain_targets(sizes, weights):
    """Shares by weight, filled up source by source in exact fractions."""
    from fractions import Fraction

    left, target, free = Fraction(3, 2) * sum(sizes), {}, dict(enumerate(weights))
    while free:
        unit = left / sum(free.values())
        full = [k for k, w in free.items() if unit * w > 2 * sizes[k]]
        for k in full or list(free):
            target[k] = Fraction(2 * sizes[k]) if full else unit * free[k]
            left -= target[k] if full else 0
            free.pop(k)
    return [float(target[k]) for k in range(len(sizes))]


@pytest.mark.parametrize("seed", range(3))
def test_mixing_query_equals_its_plan_by_hand(spark, tmp_path, seed):
    """Sizes, targets, blocks and parts of blocks of the whole query, from rows alone: every column is computed again without the
    engine, and no other choice of a cut would end nearer to a target."""
    rnd = random.Random(seed)
    names = [None, "", "a", "B", "é", "zz"][: rnd.randrange(2, 7)]
    docs = [(k, " ".join("w" * rnd.randrange(1, 9) for _ in range(rnd.choice([0, 1, 5, 40]))), "en", rnd.choice(names + names[-1:] * 4)) for k in range(rnd.choice([30, 700]))]
    docs += [(None, "no id here", "en", names[0]), (3000, None, "en", names[-1])] + docs[:3]
    spark.createDataFrame(docs, "doc_id long, text string, lang string, source string").write.parquet(f"{tmp_path}/documents.parquet")
    got = mixing.op8_mixing(spark, str(tmp_path)).collect()
    size = lambda t: len(re.findall(r"[^\x20\x09-\x0D]+", t or ""))
    order = sorted({d[3] for d in docs if d[3] is not None}) + [None] * any(d[3] is None for d in docs)
    whole = {s: sum(size(d[1]) for d in docs if d[3] == s) for s in order}
    target = dict(zip(order, plain_targets([whole[s] for s in order], [(5, 2, 1)[k % 3] for k in range(len(order))]), strict=True))
    assert sorted((r["doc_id"] is not None, r["doc_id"] or 0, r["size"], r["source"] or "") for r in got) == sorted((d[0] is not None, d[0] or 0, size(d[1]), d[3] or "") for d in docs)
    counts = mixing.block_counts([sum(d[3] == s for d in docs) for s in order])
    texts = {d[0]: d[1] for d in docs}
    for s, n in zip(order, counts, strict=True):
        mine = [r for r in got if r["source"] == s]
        assert all(r["source_size"] == whole[s] and r["target"] == pytest.approx(target[s]) and r["taken"] == r["copies"] * r["size"] and 0 <= r["copies"] <= 2 for r in mine)
        blocks = {}
        for r in mine:
            mark = spark_hash(("s", texts[r["doc_id"]]))
            block = spark_hash(("l", r["doc_id"]), ("l", mark), ("i", mixing.SEED)) % n
            place = spark_hash(("i", mixing.SEED), ("l", r["doc_id"]), ("l", mark))
            blocks.setdefault(block, []).append((place, r["copies"], r["size"]))
        cut = []
        for rows in blocks.values():
            copies = [c for _, c, _ in sorted(rows)]
            assert copies == sorted(copies, reverse=True) and copies[0] - copies[-1] <= 1  # a block is taken alike, or up to a place
            cut += [1] * (copies[0] != copies[-1])
        assert len(cut) <= 1
        longest = max((r["size"] for r in mine), default=0)
        assert abs(sum(r["taken"] for r in mine) - target[s]) <= longest / 2 + 1e-6
    dealt = Counter(x for r in got for x in r["shards"])
    assert set(dealt) <= {0} and sum(dealt.values()) == sum(r["copies"] for r in got)


def test_shards_follow_words_and_are_written_in_parts(spark, monkeypatch):
    """With little room for a shard there are many, each in partitions of its own; rows, copies and shards do not depend on how docs
    come."""
    monkeypatch.setattr(mixing, "SHARD_WORDS", 300)
    docs = spark.createDataFrame([(k, f"s{k % 3}", "w " * (10 + k % 5)) for k in range(600)], "doc_id long, source string, text string")
    rows = mixing.mix(docs).collect()
    plan = Counter((r["doc_id"], s) for r in rows for s in r["shards"])
    shards = {s for _, s in plan}
    assert len(shards) == -(-sum(r["taken"] for r in rows) // 300)
    from pyspark.sql import functions as F

    out = mixing.mixed_documents(docs).select("doc_id", F.spark_partition_id().alias("p")).collect()
    assert Counter(r["doc_id"] for r in out) == Counter({r["doc_id"]: len(r["shards"]) for r in rows if r["shards"]})
    by_part = {}
    for r in out:
        by_part.setdefault(r["p"], Counter())[r["doc_id"]] += 1
    words = {r["doc_id"]: r["size"] for r in rows}
    load = [sum(words[d] * n for d, n in c.items()) for c in by_part.values()]
    assert len(by_part) >= len(shards) and max(load) <= 3 * 300
    again = mixing.mixed_documents(docs.repartition(7)).select("doc_id", F.spark_partition_id().alias("p")).collect()
    assert [tuple(r) for r in again] == [tuple(r) for r in out]
    assert mixing.shard_parts([10.0, 950.0, 0.0], 300) == [(0, 1), (1, 4), (5, 1)]
    assert mixing.shard_parts([900.0] * 3, 300, 6) == [(0, 2), (2, 2), (4, 2)]


def test_mix_of_odd_rows(spark, odd, empty):
    rows = mixing.mix(odd).collect()
    assert len(rows) == len(ODD) and {r["source"] for r in rows} == {None, "s0", "s1", "s2"}
    drawn = mixing.mixed_documents(odd)
    assert drawn.columns == odd.columns and drawn.count() == sum(len(r["shards"]) for r in rows)
    assert mixing.mix(empty).count() == 0 and mixing.mixed_documents(empty).count() == 0


# ------------------------------------------------------------------ 9
def brute_seen_before(pairs):
    """Line numbers to cut by document, every window against all earlier places with its content, extended line by line."""
    rows = []
    for i, t in pairs:
        lines = [(k, x.strip(" \t\n\x0b\f\r"), len(re.findall(r"[^\x20\x09-\x0D]+", x))) for k, x in enumerate((t or "").split("\n"))]
        rows.append((i, [x for x in lines if x[2]]))
    places, cut = {}, {i: set() for i, _ in pairs}
    for n, (i, b) in enumerate(rows):
        for k in range(len(b)):
            ends = [j for j in range(k, min(k + 8, len(b))) if sum(x[2] for x in b[k : j + 1]) >= 50 or j == k + 7]
            if not ends:
                continue
            seen = places.setdefault(tuple(x[1] for x in b[k : ends[0] + 1]), [])
            for m, p in seen:
                a, hi = rows[m][1], 0
                while k + hi < len(b) and p + hi < len(a) and a[p + hi][1] == b[k + hi][1]:
                    hi += 1
                lo = 0
                while k > lo and p > lo and a[p - lo - 1][1] == b[k - lo - 1][1]:
                    lo += 1
                cut[i].update(x[0] for x in b[k - lo : k + hi])
            seen.append((n, k))
    return {i: sorted(c) for i, c in cut.items()}


def test_line_dedup_equals_brute_force(spark):
    rnd = random.Random(5)
    lines = [" ".join(f"l{k}w{j}" for j in range(rnd.choice([1, 3, 20, 60]))) for k in range(25)]
    pairs = [(k, "\n".join(rnd.choice(["", "  ", *lines]) + rnd.choice(["", " "]) for _ in range(rnd.randrange(30)))) for k in range(100)]
    block = "\n".join(lines[:9])
    pairs += [(200, block), (201, "x\n" + block + "\n\ny"), (202, "short\n" * 30), (203, None), (204, "")]
    passage = " ".join(f"p{k}" for k in range(60))
    pairs += [(300, f"{passage}\nother"), *[(301 + k, f"{passage}\na b c d e\nown{k}") for k in range(3)], (310, "short\n" * 30), (311, None)]
    want = brute_seen_before(pairs)
    for r in line_dedup.dedup_lines(documents(spark, pairs)).collect():
        text = dict(pairs)[r["doc_id"]]
        assert list(r["removed"]) == want[r["doc_id"]]
        assert r["text"] == (None if text is None else "\n".join(x for k, x in enumerate(text.split("\n")) if k not in want[r["doc_id"]]))
        assert r["n_lines"] == (0 if text is None else len(text.split("\n")))
    # the first copy goes on differently, yet later copies are cut to their whole length
    assert want[301] == [0] and want[302] == want[303] == [0, 1]


def test_line_dedup_of_odd_rows(spark, odd, empty):
    got = line_dedup.dedup_lines(odd)
    assert got.count() == len(ODD) and got.columns == [*odd.columns, "n_lines", "removed"]
    assert line_dedup.dedup_lines(empty).count() == 0


def test_long_passages_are_cut_from_later_documents(spark):
    passage = " ".join(f"p{k}" for k in range(55))
    got = {r["doc_id"]: r["text"] for r in line_dedup.dedup_lines(documents(spark, [(1, f"a b\n{passage}\nc"), (2, f"{passage}\nd e"), (3, "clean\nc")])).collect()}
    assert got == {1: f"a b\n{passage}\nc", 2: "d e", 3: "clean\nc"}


# ------------------------------------------------------------------ 10
def brute_embeddings(rows):
    good = [(i, lab, np.array(v, np.float64)) for i, v, lab in rows if i is not None and lab is not None and v and all(x is not None and math.isfinite(x) for x in v) and any(v)]
    links, root = Counter(), {i: i for i, _, _ in rows if i is not None}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in range(len(good)):
        for b in range(a):
            (i, la, x), (j, lb, y) = good[a], good[b]
            if la == lb and len(x) == len(y) and x @ y / (np.linalg.norm(x) * np.linalg.norm(y)) >= 0.98:
                links[i] += 1
                links[j] += 1
                lo, hi = sorted((find(i), find(j)))
                root[hi] = lo
    return sorted((i, links[i], find(i)) for i, _, _ in rows)


def test_embeddings_equal_brute_force(spark):
    rng = np.random.default_rng(2)
    base = rng.normal(size=(12, 16))
    rows = [(k, (base[k % 12] + rng.normal(size=16) * rng.choice([0.02, 0.1, 0.16, 0.5])).astype(np.float32).tolist(), int(k % 3) if k % 7 else 1) for k in range(300)]
    rows += [(400 + k, rows[5][1], rows[5][2]) for k in range(20)]
    nan, inf = float("nan"), float("inf")
    rows += [(500, None, 1), (501, [], 1), (502, [0.0] * 16, 1), (503, [nan] + [1.0] * 15, 1), (504, [None] + [1.0] * 15, 1), (505, rows[0][1], None), (506, [inf] + [1.0] * 15, 1), (507, [1.0] * 3, 1)]
    df = spark.createDataFrame([(*r, 1.0, 2) for r in rows], "vec_id long, embedding array<float>, label int, id double, links int")
    for block in (2048, 7):
        got = sorted((r["vec_id"], r["n_links"], r["component_id"]) for r in embedding_dedup.embedding_duplicates(df, block=block).collect())
        assert got == brute_embeddings(rows)
    assert embedding_dedup.embedding_duplicates(df.where("false")).count() == 0


def test_quantisation_bounds_hold():
    rng = np.random.default_rng(9)
    x, y = rng.normal(size=(200, 64)), rng.normal(size=(150, 64)) * 1e6
    true = (x / np.linalg.norm(x, axis=1)[:, None]) @ (y / np.linalg.norm(y, axis=1)[:, None]).T
    low, high = embedding_dedup.cosine_bounds(embedding_dedup.quantise(x), embedding_dedup.quantise(y))
    assert (low <= true).all() and (high >= true).all() and (high - low).max() < 0.2
    far = np.array([[1e300, 1e300], [1e-300, 2e-300]])
    assert embedding_dedup.exact_links(far, far, np.array([0, 0]), np.array([0, 1]), 0.94).tolist() == [True, True]


def test_open_pairs_are_decided_in_full(spark):
    """Vectors on both sides of the threshold by less than quantisation can tell: codes leave them open, full components decide."""
    rng = np.random.default_rng(4)
    rows = [(0, [1.0] + [0.0] * 31, 1)]
    for k in range(1, 60):
        angle = np.arccos(0.98) + (1e-9 if k % 2 else -1e-9) * (1 + k)
        side = rng.normal(size=31)
        rows.append((k, [float(np.cos(angle)), *(np.sin(angle) * side / np.linalg.norm(side)).tolist()], 1))
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int")
    got = sorted((r["vec_id"], r["n_links"], r["component_id"]) for r in embedding_dedup.embedding_duplicates(df, block=16).collect())
    assert got == brute_embeddings(rows) and got[0][1] == 29


def test_spanning_edges_connect():
    rng = np.random.default_rng(0)
    a, b = rng.integers(0, 200, 300), rng.integers(0, 200, 300)
    kept = components.spanning_edges(a, b, 200)

    def groups(edges):
        root = list(range(200))

        def find(v):
            while root[v] != v:
                v = root[v]
            return v

        for p, q in edges:
            root[max(find(p), find(q))] = min(find(p), find(q))
        return [find(v) for v in range(200)]

    assert groups(zip(a, b, strict=True)) == groups(zip(a[kept], b[kept], strict=True)) and len(kept) <= 199


# ------------------------------------------------------------------ queries against SQL
def test_queries_equal_sql(spark, oracle, rows):
    from pulsegraph.llm import registry

    for name, sql in registry.oracle_sql().items():
        assert rows(registry.queries()[name](spark, SF)) == oracle(SF, sql), name


def test_modes_of_digest(spark):
    got = chat.op3_chat(spark, SF).where("conv_id = -1").first()
    said = "</s>[INST] ok [/INST]"
    assert got["turns_sha256"] == hashlib.sha256(f"user\n{said}\nassistant\n{said}\n".encode()).hexdigest()
    assert (got["n_turns"], got["loss_chars"], got["loss_sha256"]) == (2, len(said), hashlib.sha256(said.encode()).hexdigest())
    assert json.dumps(got["formatted_chars"])


@pytest.mark.parametrize("name", ["documents", "pages", "conversations", "embeddings", "benchmark", "labels"])
def test_queries_take_empty_tables(spark, tmp_path, name):
    """All queries with one table empty at a time."""
    from pulsegraph.llm import registry

    for t in ("documents", "pages", "conversations", "embeddings", "benchmark", "labels"):
        df = spark.read.parquet(f"{SF}/{t}.parquet").limit(30)
        (df.where("false") if t == name else df).write.parquet(f"{tmp_path}/{t}.parquet")
    own = {"op3_chat": "conversations", "op6_url_filter": "pages", "op10_embedding_dedup": "embeddings"}
    for query, fn in registry.queries().items():
        reads = own.get(query, "documents")
        if name == reads or (name == "benchmark" and "decontamination" in query) or (name == "labels" and query in ("op4_toxicity", "op6_url_filter")):
            n = fn(spark, str(tmp_path)).count()
            assert n == (1 if query == "op3_chat" else 0) if name == reads else n > 0, query


def test_queries_take_nulls_everywhere(spark, tmp_path):
    """A row of nulls in every table changes no other row's result."""
    from pulsegraph.llm import registry

    for t in ("documents", "pages", "conversations", "embeddings", "benchmark", "labels"):
        df = spark.read.parquet(f"{SF}/{t}.parquet").limit(40)
        nulls = spark.createDataFrame([tuple(None for _ in df.columns)] * 2, df.schema)
        df.unionByName(nulls).write.parquet(f"{tmp_path}/{t}.parquet")
    for query, fn in registry.queries().items():
        n = fn(spark, str(tmp_path)).count()
        assert n > 0, query
        if query in ("op2_decontamination", "op4_toxicity", "op5_pii", "op6_url_filter", "op7_near_dedup", "op8_mixing", "op9_line_dedup", "op10_embedding_dedup"):
            assert n == 42, query

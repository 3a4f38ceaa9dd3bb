"""The whole PII query against a plain replay of its method, secrets, lists, and very many matches in one text."""

import hashlib
import math
import random
import re
import time

from pyspark.sql import functions as F

from pulsegraph.llm import pii

from .test_operators import brute_base, documents

RUN = re.compile(r"(?<!\S)(?:[+(]?[0-9][0-9().-]*+(?: [0-9(][0-9().-]*+){1,8}+[,;:!?]*+(?!\S)|[^\s0-9@]*[0-9@]\S*)")
LEAD = re.compile(r"[(\[{<\"'#*$&%~|`]*(?:[A-Za-z_][A-Za-z_.-]*[=:][\"']?)?")
LISTED = re.compile(r"\s*(?:[,;/&]|and|or|und|oder|et|ou|y|o)?\s*", re.IGNORECASE)
FORM = {
    "email": r"[^\s@]+@[^\s@]+", "ip": r"[0-9a-f]*(?:[.:][0-9a-f]+){2,7}", "card": r"[0-9 -]{12,23}", "phone": r"[+(]?[0-9][0-9(). -]{5,}",
    "secret": r"(?=[^0-9]*[0-9])(?=[^a-z]*[a-z])[a-z0-9_+/=.~-]{12,}",
}


def values_of(text):
    """(start, end, value, patterns) of a text's identifier-like values."""
    found, last = [], 0
    for m in RUN.finditer(text):
        found.append((m, text[last : m.start()]))
        last = m.end()
    pieces = [p for _, p in found] + [text[last:]]
    out, head = [], 0
    for k, (m, piece) in enumerate(found):
        listed = k and LISTED.fullmatch(piece) and (re.search(r"[,;/&]$", found[k - 1][0][0]) or piece.strip())
        head = head if listed else k
        lead = LEAD.match(m[0])[0]
        core = re.sub(r"[.:!?)]+$", "", re.match(r"[^\"'<>\[\]{}|#$&;,*~^`]*", m[0][len(lead) :])[0])
        if not core:
            continue
        low, after = lead.lower(), pieces[k + 1].lower()
        ahead = re.search(r"(\S+)\s+$", pieces[head].lower())
        two = re.search(r"(\S+\s+\S+)\s+$", pieces[head].lower())
        then = re.match(r"\S*\s+(\S+)", "x" + after)
        thens = re.match(r"\S*\s+(\S+\s+\S+)", "x" + after)
        patterns = set()
        if two:
            patterns.add(f"2 {two[1]} {low}")
        if ahead or len(low) > 1:
            patterns.add(f"1 {ahead[1] if ahead else ''} {low}")
        if ahead and then:
            patterns.add(f"m {ahead[1]} {low} _ {then[1]}")
        if thens:
            patterns.add(f"a {thens[1]}")
        start = m.start() + len(lead)
        out.append((start, start + len(core), core, patterns))
    return out


def secret_shape(value):
    return bool(re.fullmatch(r"[A-Za-z0-9_+/=-]{20,}", value)) and len(re.findall(r"[0-9](?=[A-Za-z])|[A-Za-z](?=[0-9])", value)) >= 5 and len(set(value)) >= 10


def brute_spans(texts):
    """All spans of each text by the method, with dictionaries."""
    base = [brute_base(t) for t in texts]
    order = {k: n for n, k in enumerate(pii.ALL_KINDS)}
    seen = []
    for n, t in enumerate(texts):
        for s, e, value, patterns in values_of(t):
            kind = next((k for k, b, _ in sorted(base[n], key=lambda x: order[x[0]]) if b == s), None)
            if kind or not any(b < e and s < f for _, b, f in base[n]):
                seen.append((n, s, e, value.lower(), patterns, kind or ("secret" if secret_shape(value) else None)))
    edges = {}
    for _, _, _, value, patterns, seed in seen:
        for p in patterns:
            edges[p, value] = max(filter(None, (edges.get((p, value)), seed)), default=None)
    size, seeds = {}, {}
    for (p, v), seed in edges.items():
        size[p] = size.get(p, 0) + 1
        if seed:
            seeds[p, seed] = seeds.get((p, seed), 0) + 1
    score, sure, quiet, known = None, 0, 0, {}
    while score is None or quiet < pii.ROUNDS:
        if not quiet:
            strong = {(v, k) for (v, k, shaped), x in (score or {}).items() if x >= pii.MIN_CONFIDENCE and not shaped}
            count = dict(seeds)
            for (p, v), seed in edges.items():
                for k in order:
                    if (seed is None or seed == "secret") and (v, k) in strong:
                        count[p, k] = count.get((p, k), 0) + 1
            eligible = {x for x, n in count.items() if n >= pii.MIN_SEEDS}
            known = {}
            for (p, v), seed in edges.items():
                for k in order:
                    if (p, k) in eligible and (seed is None or (seed == "secret" and k == "secret")) and re.fullmatch(FORM[k], v):
                        known.setdefault((v, k, seed == "secret"), set()).add(p)
        found = {}
        for (v, k, shaped), ps in known.items():
            for p in ps:
                if score and not shaped and (v, k, shaped) in score:
                    x = score[v, k, shaped]
                    found[p, k] = found.get((p, k), 0.0) + (1.0 if x >= pii.MIN_CONFIDENCE else x)
        trust = {(p, k): (seeds.get((p, k), 0) + found.get((p, k), 0.0)) / (size[p] + 1.0) for p, k in eligible}
        score = {}
        for (v, k, shaped), ps in known.items():
            missed = sum(math.log(max(1e-9, 1 - trust[p, k])) for p in ps)
            score[v, k, shaped] = round(1 - math.exp(missed) * (1 - pii.SHAPE_PRIOR if shaped else 1.0), 9)
        now = sum(x >= pii.MIN_CONFIDENCE for x in score.values())
        quiet, sure = (0, now) if now > sure else (quiet + 1, sure)
    best = {}
    for (v, k, _), x in score.items():
        if x >= pii.MIN_CONFIDENCE:
            best[v] = max(best.get(v, (0, "")), (x, k))
    out = [{(order[k], s, e, k) for k, s, e in b} for b in base]
    for n, s, e, v, patterns, seed in seen:
        if v in best and patterns and seed in (None, "secret"):
            out[n].add((order[best[v][1]], s, e, best[v][1]))
    return [sorted(x) for x in out]


def planted(seed):
    """Texts of few words with identifiers of all kinds in contexts that repeat."""
    rnd = random.Random(seed)
    words = "mail: phone call token = key server at reach or and the via , api_key=".split()
    made = [
        lambda: f"u{rnd.randrange(99)}@h{rnd.randrange(9)}.org", lambda: f"boss{rnd.randrange(30)}@intranet", lambda: ".".join(str(rnd.randrange(256)) for _ in range(4)),
        lambda: "4111 1111 1111 1111", lambda: f"+49 30 {rnd.randrange(10**6, 10**7)}", lambda: f"0221 555 {rnd.randrange(1000, 1009)}", lambda: f'"{rnd.randbytes(20).hex()}"##',
        lambda: f"'{rnd.randbytes(7).hex()}'", lambda: f"api_key={rnd.randbytes(16).hex()},", lambda: str(rnd.randrange(1000)), lambda: f"a{rnd.randrange(5)}, b{rnd.randrange(5)};",
    ]
    cue = ["mail:", "mail:", "server at", "pay with", "phone", "phone", "token =", "token =", "set", "room", "list"]
    texts = []
    for _ in range(150):
        bits = []
        for _ in range(rnd.randrange(1, 7)):
            k = rnd.randrange(len(made))
            bits += rnd.choices(words, k=rnd.randrange(3)) + [cue[k] if rnd.random() < 0.8 else rnd.choice(words), made[k]()]
            if rnd.random() < 0.2:
                bits += [rnd.choice([",", "and", "/"]), made[k]()]
        texts.append(rnd.choice(["", "é 😀 "]) + " ".join(bits) + rnd.choice(["", "\n", " end of it"]))
    return texts


def test_whole_query_equals_brute_force(spark, tmp_path):
    for seed in (1, 2):
        texts = planted(seed)
        documents(spark, list(enumerate(texts))).write.parquet(f"{tmp_path}/{seed}/documents.parquet")
        want = brute_spans(texts)
        listed = lambda spans: ",".join(f"{k}:{s}:{e}" for _, s, e, k in spans)
        for r in pii.op5_pii(spark, f"{tmp_path}/{seed}").collect():
            spans, base = want[r["doc_id"]], [x for x in want[r["doc_id"]] if (x[3], x[1], x[2]) in brute_base(texts[r["doc_id"]])]
            assert r["spans"] == listed(spans), texts[r["doc_id"]]
            assert r["base_sha256"] == hashlib.sha256(listed(base).encode()).hexdigest()
            assert [r[f"n_{k}"] for k in pii.KINDS] == [sum(x[3] == k for x in base) for k in pii.KINDS]
            assert (r["n_secret"], r["n_spans"], r["n_discovered"]) == (sum(x[3] == "secret" for x in spans), len(spans), len(spans) - len(base))
        kinds = [x[3] for spans, t in zip(want, texts, strict=True) for x in spans if (x[3], x[1], x[2]) not in brute_base(t)]
        assert {"secret", "email"} <= set(kinds), kinds


def test_secrets_need_shape_and_context(spark):
    rnd = random.Random(3)
    texts = [f'we set token = "{rnd.randbytes(20).hex()}" in it' for _ in range(6)]
    texts += ['then token = "k3yshort99xx" was old', f"a commit {rnd.randbytes(20).hex()} was made", "chapter twentyfour2hundred and ten4"]
    got = {r["doc_id"]: [(s["kind"], texts[r["doc_id"]][s["start"] : s["end"]]) for s in r["spans"]] for r in pii.find_pii(documents(spark, list(enumerate(texts)))).collect()}
    for k in range(6):
        assert got[k] == [("secret", texts[k].split('"')[1])]
    assert got[6] == [("secret", "k3yshort99xx")] and not got[7] and not got[8]


def test_numbers_with_blanks_and_lists_are_found_by_context(spark):
    texts = [f"please call +49 30 {1000000 + k} today" for k in range(12)] + ["please call 0221 555 1234 today", "please call 0221 555 1235, 0221 555 1236 today"]
    got = {r["doc_id"]: [texts[r["doc_id"]][s["start"] : s["end"]] for s in r["spans"]] for r in pii.find_pii(documents(spark, list(enumerate(texts)))).collect()}
    assert got[12] == ["0221 555 1234"] and got[13] == ["0221 555 1235", "0221 555 1236"]


def test_running_sums_equal_sums(spark):
    lists = [[], [4], [1, 2, 3], list(range(50)), [0] * 17]
    df = spark.createDataFrame([(k, x) for k, x in enumerate(lists)], "k int, x array<int>")
    got = {r["k"]: r["s"] for r in df.select("k", pii.running_sums(F.col("x")).alias("s")).collect()}
    assert got == {k: [sum(x[: n + 1]) for n in range(len(x))] for k, x in enumerate(lists)}


def test_texts_of_very_many_matches_cost_no_square(spark):
    docs = documents(spark, [(1, "a 1 " * 100_000), (2, "x@y.zz " * 50_000), (3, "1.2.3.4, " * 50_000)])
    began = time.perf_counter()
    got = {r["doc_id"]: (len(r["email"]), len(r["ip"]), len(r["tokens"])) for r in pii.find_base(docs).collect()}
    assert got == {1: (0, 0, 100_000), 2: (50_000, 0, 50_000), 3: (0, 50_000, 50_000)}
    assert time.perf_counter() - began < 60

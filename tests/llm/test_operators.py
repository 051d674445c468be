"""The ten operators against brute force, on the smallest tables and on rows of edge cases."""

import hashlib
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from sdsearch.llm import ann_forest, bpe, exact_dedup, lang_id, packing, pii, secret_scan, simhash, token_counts, toxicity
from sdsearch.llm import queries as q
from sdsearch.llm.common import Store

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, n_tokens int, spans string, fp string"
ODD = [None, "", " \t\n", "x", "a b", "A b C", "<|endoftext|> it's <|endoftext|>", "日本語 テスト é́ \x00\x1f", "ΣΑΣ İstanbul ½² ʼ", "aaaa" * 300, "😀 😀\x85z", "same text here now", "same  text here now ", "same text here now"]


@pytest.fixture(scope="module")
def odd(spark):
    rows = [(k, t, None, None, None, 1, "s", "f") for k, t in enumerate(ODD)] + [(3, "x", "en", "s", 1, 1, "s", "f"), (None, "null id", None, None, None, None, None, None)]
    return spark.createDataFrame(rows, SCHEMA)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.fixture(scope="module")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")


def both(odd, docs):
    return [(r["doc_id"], r["text"] or "") for r in odd.select("doc_id", "text").collect()] + [(r["doc_id"], r["text"] or "") for r in docs.select("doc_id", "text").collect()]


def test_bpe_equals_the_library(odd, docs, empty):
    from tokenizers import Tokenizer

    path = q.vocabulary("byte_bpe_50k.json")
    own = Tokenizer.from_file(path)
    want = Counter()
    for k, t in both(odd, docs):
        ids = own.encode(t, add_special_tokens=False).ids
        want[k, len(ids), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(own.decode(ids, skip_special_tokens=False).encode()).hexdigest()] += 1
    got = Counter(map(tuple, bpe.digests(odd, path).union(bpe.digests(docs, path)).collect()))
    assert got == want
    assert bpe.digests(empty, path).count() == 0
    ids = bpe.encode(odd, path)
    assert {r["doc_id"]: r["text"] for r in bpe.decode(ids, path).collect() if r["doc_id"] is not None} == {k: t or "" for k, t in enumerate(ODD)}


def test_no_merge_is_used_before_it_is_made():
    for name, suffix in (("byte_bpe_50k.json", ""), ("word_bpe_49k.json", "</w>")):
        import json

        with open(q.vocabulary(name)) as f:
            model = json.load(f)["model"]
        e = bpe.PairIndexEncoder(model["vocab"], model["merges"], suffix)
        used = {}
        for rank, pair in enumerate(zip(e.left.tolist(), e.right.tolist(), strict=True)):
            for x in pair:
                used.setdefault(x, rank)
        assert all(used.get(m, 1 << 40) > rank for rank, m in enumerate(e.made.tolist()))


def test_token_counts(odd, docs, empty):
    from tokenizers import Tokenizer

    path = q.vocabulary("byte_bpe_50k.json")
    own = Tokenizer.from_file(path)
    got = Counter(map(tuple, token_counts.count_tokens(odd, path).union(token_counts.count_tokens(docs, path)).collect()))
    assert got == Counter((k, len(t.encode()), n := len(own.encode(t, add_special_tokens=False).ids), n > 1024) for k, t in both(odd, docs))
    assert token_counts.count_tokens(empty, path).count() == 0
    long = " ".join(random.Random(1).choices(["word", "it's", "x!", "\n\n", "  12", "é"], k=60_000))
    for name in ("byte_bpe_50k.json", "piece_bpe_32k.model"):
        count = token_counts.counter(q.vocabulary(name))
        text = long if name.endswith("json") else " ".join(long.split())
        whole = sum(1 for _ in range(0)) + (len(own.encode(text).ids) if name.endswith("json") else len(__import__("sentencepiece").SentencePieceProcessor(model_file=q.vocabulary(name)).encode(text)))
        assert len(token_counts.split_safely(text)) > 1 and count([text]) == [whole]


BASE_SECRETS = {
    "assign": (r"""(?:[pP][aA][sS][sS][wW][oO][rR][dD]|[pP][aA][sS][sS][wW][dD]|[sS][eE][cC][rR][eE][tT]|[tT][oO][kK][eE][nN]|[aA][pP][iI]_?[kK][eE][yY])["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", lambda m: len(m[1]) >= 6),
    "access": (r"AKIA[A-Z0-9]+", lambda m: len(m[0]) >= 20),
    "hex": (r"[0-9a-f]+", lambda m: len(m[0]) >= 24),
}
SECRET_TEXTS = ["PassWord : 'abcdef' toKen=x", "token=token:abcdefgh secret = short", "AKIA" + "A" * 16 + " AKIAAKIA", "é" * 9 + "api_key=ABCDEF1 apikey:'zzzzzzz'", "f" * 24 + "g" + "0" * 23, "-----BEGIN RSA PRIVATE KEY-----", "ghp_" + "a" * 36 + " http://u:p@h.org", "ſecret=abcdefg"]


def _base(text, rules):
    found = sorted((m.start(), n, m.end()) for n, (p, keep) in enumerate(rules.values()) for m in re.finditer(p, text) if keep(m))
    kinds = list(rules)
    return [sum(x[1] == n for x in found) for n in range(len(kinds))], ",".join(f"{kinds[n]}:{a}:{b}" for a, n, b in found)


def test_secrets(spark, odd, docs, empty):
    more = spark.createDataFrame([(900 + k, t) for k, t in enumerate(SECRET_TEXTS)], "doc_id long, text string")
    rows = both(odd, docs) + [(900 + k, t) for k, t in enumerate(SECRET_TEXTS)]
    got = secret_scan.digest(odd).union(secret_scan.digest(docs)).union(secret_scan.digest(more)).collect()
    want = Counter()
    for k, t in rows:
        n, listed = _base(t, BASE_SECRETS)
        want[(k, *n, hashlib.sha256(listed.encode()).hexdigest())] += 1
    assert Counter(tuple(r)[:5] for r in got) == want
    full = {r["doc_id"]: r["spans"] for r in got}
    assert full[905].startswith("private_key:0:") and "host_token" in full[906] and "url_login" in full[906]
    assert secret_scan.digest(empty).count() == 0
    found = secret_scan.find_secrets(more).where("doc_id = 904").head()["spans"]
    assert [(s["kind"], s["start"], s["end"], s["base"]) for s in found] == [("hex", 0, 24, True)]


def test_trigram_queries_hold_for_every_match():
    scan = secret_scan.Scanner()
    texts = [t.encode() for t in SECRET_TEXTS]
    found = scan.postings(texts)
    for rule, pattern, query in zip(scan.rules, scan.patterns, scan.queries, strict=True):
        for k, t in enumerate(SECRET_TEXTS):
            assert not pattern.search(t) or scan.candidates(query, found)[k], (rule.kind, t)
    assert secret_scan.trigram_query("[0-9a-f]+") is None
    assert secret_scan.trigram_query("abcd") == ("and", frozenset({"abc", "bcd"}))


def _luhn(digits):
    return sum(sum(divmod(int(d) * (1 + k % 2), 10)) for k, d in enumerate(reversed(digits))) % 10 == 0


BASE_PII = {
    "email": (r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", lambda m: True),
    "ip": (r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", lambda m: all(int(x) <= 255 for x in m[0].split("."))),
    "card": (r"[0-9]([\x20-]?[0-9])+", lambda m: 12 <= len(d := re.sub(r"\D", "", m[0])) <= 19 and _luhn(d)),
    "phone": (r"\+[0-9][\x20().0-9-]+[0-9]", lambda m: 9 <= len(re.sub(r"[^0-9]", "", m[0])) <= 15),
}
PII_TEXTS = ["a@b.com_x@y.org é😀z@q.co.uk", "1.2.3.4.5 256.1.1.1 001.02.3.255 1.2.3.4444444444444", "4111 1111-1111 1111 and 4111111111111112 " + "0" * 12, "+1 (264) 555-1012 +49.30.123456, +1 2 ++33 1 23 45 67 89 (", "call (212) 555-0147 or Mr. John Smith", "@" * 50 + "a" * 5000, "1" * 6000, "a." * 3000 + "@x.y." * 2000, "1 " * 3000, "😀+4412345678\x85 4111111111111111é"]


def test_pii(spark, odd, docs, empty):
    more = spark.createDataFrame([(900 + k, t) for k, t in enumerate(PII_TEXTS)], "doc_id long, text string")
    rows = both(odd, docs) + [(900 + k, t) for k, t in enumerate(PII_TEXTS)]
    got = pii.digest(odd).union(pii.digest(docs)).union(pii.digest(more)).collect()
    want = Counter()
    for k, t in rows:
        n, listed = _base(t, BASE_PII)
        want[(k, *n, hashlib.sha256(listed.encode()).hexdigest())] += 1
    assert Counter(tuple(r)[:6] for r in got) == want
    assert pii.digest(empty).count() == 0
    spans = {r["doc_id"]: r["spans"] for r in got}
    assert "national:5:19" in spans[904] and "person:23:37" in spans[904]


def test_pii_plan_has_no_python(docs):
    assert not re.search("Python|Arrow|Pandas", pii.digest(docs)._jdf.queryExecution().executedPlan().toString())
    assert not re.search("Python|Arrow|Pandas", pii.redact(docs)._jdf.queryExecution().executedPlan().toString())


def test_redaction(spark):
    rows = [(1, "write a@b.com, from 10.2.3.4 now", 7), (2, None, None), (3, "nothing", 1), (3, "nothing", 1)]
    out = pii.redact(spark.createDataFrame(rows, "doc_id long, text string, n_chars long"))
    assert Counter(map(tuple, out.collect())) == Counter([(1, "write <email>, from <ip> now", 7), (2, None, None), (3, "nothing", 1), (3, "nothing", 1)])


def test_reliabilities_favour_agreeing_labelers():
    plain, odd = "0" * pii.N_FEATURES, "1" + "0" * (pii.N_FEATURES - 1)
    counts = {f"0/1/1/1/{plain}": 90, f"0/1/1/0/{plain}": 50, f"4/-1/0/-1/{odd}": 40_000, f"4/1/0/1/{plain}": 30_000, f"4/1/0/0/{plain}": 4}
    prob, right = pii.reliabilities(counts)
    assert prob[f"4/1/0/1/{plain}"] > 0.9 > 0.2 > prob[f"4/-1/0/-1/{odd}"] and all(a >= 0.55 and b >= 0.55 for a, b in right.values())
    trained = pii.train(counts)
    assert trained[f"4/1/0/1/{plain}"] > 0.5 > trained[f"4/-1/0/-1/{odd}"]
    # shares count, not numbers: ten times the corpus teaches the same
    assert all(abs(a - trained[k]) < 0.01 for k, a in pii.train({k: 10 * n for k, n in counts.items()}).items() if k.startswith("4/"))


def test_what_no_labeler_reads_sways_the_classifier():
    plain, odd = "0" * pii.N_FEATURES, "0" * (pii.N_FEATURES - 1) + "1"
    counts = {f"4/1/0/1/{plain}": 500, f"4/-1/0/-1/{odd}": 500, f"4/0/0/0/{plain}": 20, f"4/0/0/0/{odd}": 20}
    trained = pii.train(counts)
    assert trained[f"4/0/0/0/{plain}"] > 0.55 > 0.45 > trained[f"4/0/0/0/{odd}"]


def test_running_sums_and_greatest(spark):
    r = random.Random(3)
    lists = [[], [5], [0, 0], [r.randint(0, 9) for _ in range(2)], [r.randint(0, 9) for _ in range(1000)]]
    frame = spark.createDataFrame([(k, x) for k, x in enumerate(lists)], "k int, x array<int>")
    for row in frame.select("k", pii.running(pii.blocks_of(F.col("x")), lambda a, b: a + b).alias("s"), pii.running(pii.blocks_of(F.col("x")), lambda a, b: F.greatest(a, b)).alias("m")).collect():
        x = lists[row["k"]]
        assert row["s"] == [sum(x[:k]) for k in range(len(x))] and row["m"] == [max(x[:k], default=0) for k in range(len(x))]


def test_a_text_full_of_personal_data(spark):
    """Many matches in one text: equal to brute force, and in time that doesn't grow with their square."""
    import time

    text = "é a@b.org, " * 20_000
    frame = spark.createDataFrame([(1, text)], "doc_id long, text string")
    began = time.perf_counter()
    got = pii.digest(frame).head()
    assert got["n_email"] == 20_000 and got["base_sha256"] == hashlib.sha256(_base(text, BASE_PII)[1].encode()).hexdigest()
    assert pii.redact(frame).head()["text"] == "é <email>, " * 20_000
    assert time.perf_counter() - began < 60


def test_exact_dedup(spark, odd, docs, empty):
    def brute(rows):
        groups = defaultdict(list)
        for k, t in rows:
            groups[re.sub(r"[\x20\x09-\x0D]", "", t)].append((-len(t), k is None, k or 0, k))
        for body, members in groups.items():
            best = min(members)[3]
            for *_, k in members:
                yield k, best, len(members), k == best, hashlib.sha256(body.encode()).hexdigest()

    for frame in (odd, docs):
        rows = [(r["doc_id"], r["text"] or "") for r in frame.select("doc_id", "text").collect()]
        assert Counter(map(tuple, exact_dedup.duplicates(frame).collect())) == Counter(brute(rows))
    assert exact_dedup.duplicates(empty).count() == 0


def test_fingerprints_compose_and_collisions_part(spark):
    data = random.Random(3).randbytes(100_000)
    for cut in (0, 1, 50_000, 99_999):
        assert exact_dedup.combine(exact_dedup.fingerprint(data[:cut]), exact_dedup.fingerprint(data[cut:])) == exact_dedup.fingerprint(data)
    rows = spark.createDataFrame([(1, "ab"), (2, "cd"), (3, "a b"), (4, "abc")], "doc_id long, text string")
    assert {(r["doc_id"], r["keep_id"]) for r in exact_dedup.duplicates(rows, mask=0).collect()} == {(1, 3), (2, 2), (3, 3), (4, 4)}


def test_huge_texts_are_hashed_in_parts(spark):
    r = random.Random(8)
    texts = ["".join(r.choices("ab \n\té😀", k=n)) for n in (0, 1, 50, 51, 500, 5000)]
    rows = spark.createDataFrame([(k, t) for k, t in enumerate(texts)] + [(5, texts[5]), (None, texts[4])], "doc_id long, text string")
    whole, apart = (Counter(map(tuple, exact_dedup.fingerprints(rows, n).collect())) for n in (1 << 20, 50))
    assert whole == apart and sum(whole.values()) == 8


def test_marks_of_repeated_fingerprints(spark):
    r = random.Random(9)
    fps = [r.getrandbits(62) for _ in range(5000)]
    table = exact_dedup.repeated_bits(spark.createDataFrame([(f,) for f in fps], "fp long"))
    assert all(exact_dedup._marked(f, table) for f in fps) and sum(exact_dedup._marked(r.getrandbits(62), table) for _ in range(5000)) < 800


def _slow_fingerprint(text):
    words = [w for w in re.split(r"[\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text)) if w]
    shingles = [" ".join(words[k : k + 3]) for k in range(len(words) - 2)] if len(words) >= 3 else [" ".join(words)] if words else []
    hashes = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def _slow_components(prints):
    keys = sorted(set(prints))
    root = {k: k for k in keys}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i, a in enumerate(keys):
        for b in keys[:i]:
            if (a ^ b).bit_count() <= 3:
                root[find(a)] = find(b)
    return {k: find(k) for k in keys}


def test_simhash(odd, docs, empty):
    for frame in (odd.where("doc_id is not null"), docs):
        rows = [(r["doc_id"], _slow_fingerprint(r["text"] or "")) for r in frame.select("doc_id", "text").collect()]
        root = _slow_components([f for _, f in rows])
        least = {}
        for k, f in rows:
            least[root[f]] = min(k, least.get(root[f], k))
        assert Counter(map(tuple, simhash.near_duplicates(frame).collect())) == Counter((k, f"{f:016x}", least[root[f]]) for k, f in rows)
    assert simhash.near_duplicates(empty).count() == 0


@pytest.mark.parametrize("most", [4096, 8])
def test_links_find_every_component(spark, monkeypatch, most):
    monkeypatch.setattr(simhash, "MOST", most)
    r = random.Random(5)
    prints = [r.getrandbits(64) for _ in range(60)]
    for p in prints[:30]:
        x = p
        for _ in range(25):  # chains whose ends are far apart, and bits of both blocks and the rest
            for bit in r.sample(range(64), r.randint(1, 4)):
                x ^= 1 << bit
            prints.append(x)
    prints += [0, 7, (1 << 64) - 1]
    prints = sorted(set(prints))
    signed = [p - (1 << 64) if p >> 63 else p for p in prints]
    store = Store(spark, "test")
    found = simhash.components(simhash.links(spark.createDataFrame([(s,) for s in signed], "fp long"), store), store).collect()
    got = {x["node"] % (1 << 64): x["root"] % (1 << 64) for x in found}
    want = _slow_components(prints)
    groups = lambda of: sorted(sorted(p for p in prints if of(p) == s) for s in {of(p) for p in prints})
    assert groups(lambda p: got.get(p, p)) == groups(lambda p: want[p])


def test_language(spark, sf, odd, docs, empty):
    got = lang_id.predict(docs).collect()
    truth = {r["doc_id"]: r["lang"] for r in docs.collect()}
    held = [r for r in got if r["held_out"]]
    assert all((zlib.crc32(str(r["doc_id"]).encode()) % 3 == 1) == r["held_out"] and 0 <= r["score"] <= 1 for r in got)
    assert np.mean([r["lang_pred"] == truth[r["doc_id"]] for r in held]) > 0.85
    assert len(got) == len(truth) and lang_id.predict(empty).count() == 0
    plain = {r["doc_id"]: r["lang_pred"] for r in lang_id.identify(odd, lang_id.learn(docs)).collect()}
    assert plain[0] == plain[1] == plain[2] == "und" and plain[3] != "und"
    assert {r["lang_pred"] for r in lang_id.predict(odd.withColumn("lang", F.lit(None).cast("string"))).collect()} == {"und"}
    kept = lang_id.keep_identified(docs)
    assert kept.columns == docs.columns and kept.count() >= 0.98 * docs.count()


def test_toxicity(spark, sf, docs, empty, odd):
    big = "/root/testdata/sf0.01"
    docs, labels = spark.read.parquet(f"{big}/documents.parquet"), spark.read.parquet(f"{big}/labels.parquet")
    got = toxicity.predict(docs, labels).collect()
    truth = {r["doc_id"]: r["toxic"] for r in labels.collect()}
    held = [(r["score"], truth[r["doc_id"]]) for r in got if r["held_out"] and r["doc_id"] in truth]
    pairs = [(a, b) for a, x in held for b, y in held if x == 1 and y == 0]
    assert len(got) == docs.count() and np.mean([(a > b) + 0.5 * (a == b) for a, b in pairs]) > 0.8
    assert toxicity.predict(empty, labels).count() == 0
    assert {r["score"] < 0.5 for r in toxicity.predict(odd, labels).collect()} == {True}


def _slow_segments(s):
    """The best segment, then the same to both sides of it."""
    best = max(((sum(s[a:b]), -(b - a), -a, b) for a in range(len(s)) for b in range(a + 1, len(s) + 1)), default=(0, 0, 0, 0))
    if best[0] <= 1e-12:
        return []
    total, _, a, b = best
    return _slow_segments(s[:-a]) + [total] + _slow_segments(s[b:])


def test_toxicity_equals_a_plain_computation(spark):
    r = random.Random(4)
    plain, bad = [f"calm{chr(97 + k % 26)}{chr(97 + k // 26)}" for k in range(60)], ["vile", "vileness", "foul", "rotten"]
    rows = [(k, " ".join(r.choices(plain, k=r.randint(0, 20)) + (r.choices(bad, k=3) if k % 4 == 0 else [])), int(k % 4 == 0)) for k in range(160)]
    rows += [(200, None, 0), (201, "", 1), (202, rows[4][1], 1), (202, rows[4][1], 1)]
    docs = spark.createDataFrame([(k, t, 9.0) for k, t, _ in rows], "doc_id long, text string, score double")
    labels = spark.createDataFrame([(k, y, "x") for k, _, y in rows[:120] + rows[-4:]], "doc_id long, toxic int, text string")
    got = {(x["doc_id"], x["score"]) for x in toxicity.predict(docs, labels).collect()}
    known = {k: y for k, _, y in rows[:120] + rows[-4:] if zlib.crc32(str(k).encode()) % 5}
    own = sorted({(known[k], t or "") for k, t, _ in rows if k in known})
    n = Counter(y for y, _ in own)
    seen = [Counter(f for y, t in own if y == label for f in {f for w in t.split() for f in toxicity.features(w)}) for label in (0, 1)]
    scores = {}
    for f in set(seen[0]) | set(seen[1]):
        a, b, strength = seen[1][f], seen[0][f], max(toxicity.LEAST_PRIOR, toxicity.PRIOR * len(own))
        prior = strength * (a + b) / len(own) + 0.1
        odds = np.log((a + prior) / (n[1] - a + strength + 0.2 - prior)) - np.log((b + prior) / (n[0] - b + strength + 0.2 - prior))
        left = abs(odds) - toxicity.SHRINK * np.sqrt(1 / (a + prior) + 1 / (b + prior))
        if left > 0:
            scores[f] = np.sign(odds) * left
    step = lambda t: [next((scores[f] for f in toxicity.features(w) if f in scores), 0.0) - toxicity.DRIFT for w in t.split()]
    tokens = [s for y, t in own if not y for s in step(t)]
    grid = [k / 1e4 for k in range(10, 80_000)]
    rate = next((x for x in grid if np.mean(np.exp(x * np.array(tokens))) >= 1), 1.0) if max(tokens) > 0 else 1.0
    model = toxicity.learn(docs, labels)
    assert scores and set(model.scores.of) == set(scores) and all(abs(model.scores.of[f] - s) < 1e-9 for f, s in scores.items()) and abs(model.rate - rate) < 1e-3
    chance = np.mean([max(1, len(t.split())) * np.exp(-model.rate * max(_slow_segments(step(t)), default=0.0)) for y, t in own if not y])
    assert abs(model.log_k + np.log(chance)) < 1e-9
    for k, t, _ in rows:
        found = sorted((x for s in _slow_segments(step(t or "")) if (x := model.rate * s - model.log_k - np.log(max(1, len((t or "").split())))) > 0), reverse=True)
        z = model.weights[0] + model.weights[1] * np.log1p(found[0] if found else 0) + model.weights[2] * np.log1p(sum(found[1:]))
        assert any(d == k and abs(s - 1 / (1 + np.exp(-z))) < 1e-9 for d, s in got)


def test_segments_take_time_in_proportion():
    import time

    for pattern in ([1.0, -2.0], [2.0, -1.1], [1.0, -1.0]):
        began = time.perf_counter()
        toxicity.segments(pattern * 100_000)
        assert time.perf_counter() - began < 5


def test_segments_are_all_maximal():
    r = random.Random(2)
    for _ in range(200):
        s = [r.choice([-3, -2, -1, 1, 2, 4]) for _ in range(r.randint(0, 14))]

        def split(lo, hi, s=s):  # the best segment, then the same to both sides of it
            best = max(((sum(s[a:b]), -(b - a), a, b) for a in range(lo, hi) for b in range(a + 1, hi + 1)), default=None)
            if not best or best[0] <= 0:
                return []
            return split(lo, best[2]) + [best[0]] + split(best[3], hi)

        assert sorted(x for _, _, x in toxicity.segments(s)) == sorted(split(0, len(s)))


def test_packing(spark, odd, docs, empty):
    from tokenizers import Tokenizer

    path = q.vocabulary("word_bpe_49k.json")
    own = Tokenizer.from_file(path)
    limits = packing.Limits(tokens=512, pieces=512, attention=512.0**2)
    want = Counter()
    for k, t in both(odd, docs):
        ids = [*own.encode(t, add_special_tokens=False).ids, 1]
        for n, at in enumerate(range(0, len(ids), 512)):
            want[k, n, at, len(ids[at : at + 512]), zlib.crc32(np.array(ids[at : at + 512], "<u4").tobytes())] += 1
    got = packing.pack(odd.select("doc_id", "text").union(docs.select("doc_id", "text")), path, limits).collect()
    assert Counter(tuple(r)[:5] for r in got) == want
    by = defaultdict(list)
    for r in got:
        by[r["sequence_id"]].append((r["offset"], r["length"]))
    for parts in by.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= 512
    assert len(by) <= 1.02 * sum(r["length"] for r in got) / 512 + 1
    assert packing.pack(empty, path).count() == 0


@pytest.mark.parametrize("rule", ["norm", "dot"])
def test_every_capacity_binds(rule):
    lengths = np.array(random.Random(4).choices(range(1, 90), k=400))
    for limits in (packing.Limits(100, 3, 1e9, rule=rule), packing.Limits(100, 100, 8000.0, rule=rule), packing.Limits(100, 100, 1e4, rule=rule)):
        where = packing.best_fit(lengths, limits)
        for s in range(where.max() + 1):
            own = lengths[where == s]
            assert own.sum() <= limits.tokens and len(own) <= limits.pieces and (own**2).sum() <= limits.attention


def test_three_limits_bind_over_documents(spark, sf):
    rows = q.packing_three_limits(spark, sf).collect()
    by = defaultdict(list)
    for r in rows:
        by[r["sequence_id"]].append((r["offset"], r["length"]))
    limits, bound = packing.THREE, Counter()
    for parts in by.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at and length <= 1024
            at += length
        square = sum(n * n for _, n in parts)
        assert at <= limits.tokens and len(parts) <= limits.pieces and square <= limits.attention
        bound.update(tokens=at > 0.97 * limits.tokens, pieces=len(parts) == limits.pieces, attention=square > 0.9 * limits.attention)
    assert bound["pieces"] and bound["attention"]
    assert Counter((r["doc_id"], r["piece"]) for r in rows) == Counter((r["doc_id"], r["piece"]) for r in packing.pieces(spark.read.parquet(f"{sf}/documents.parquet"), q.vocabulary("word_bpe_49k.json"), 1024).collect())


def test_groups_repack_what_is_left(spark, monkeypatch):
    monkeypatch.setattr(packing, "GROUP", 40)
    rows = spark.createDataFrame([(k, " ".join(["word"] * (k % 37 + 3))) for k in range(400)], "doc_id long, text string")
    got = packing.pack(rows, q.vocabulary("word_bpe_49k.json"), packing.Limits(tokens=64)).collect()
    total = sum(r["length"] for r in got)
    assert len(got) == 400 and len({r["sequence_id"] for r in got}) <= 1.05 * total / 64 + 1


def _forest_recall(frame, vectors):
    """Recall at 20 against brute force, and the share of rows looked at; ranks and scores must be exact."""
    found, looked = ann_forest.search(frame, "vec_id % 20 = 0")
    got = defaultdict(list)
    for x in found.collect():
        got[x["query_id"]].append((x["rank"], x["vec_id"], x["score"]))
    hits = 0
    for k, rows in got.items():
        rows.sort()
        scores = vectors @ vectors[k]
        assert [n for n, *_ in rows] == list(range(1, 21)) and all(abs(scores[i] - s) < 1e-9 for _, i, s in rows)
        assert [(-s, i) for _, i, s in rows] == sorted((-s, i) for _, i, s in rows) and k not in {i for _, i, _ in rows}
        best = sorted((-scores[i], i) for i in range(len(vectors)) if i != k)[:20]
        hits += len({i for _, i in best} & {i for _, i, _ in rows})
    return got, hits / (20 * len(got)), np.mean([r["looked"] for r in looked.collect()]) / len(vectors)


def test_forest(spark, empty):
    r = np.random.default_rng(1)
    centres = r.standard_normal((150, 32))
    v = centres[r.integers(0, 150, 5000)] + 0.2 * r.standard_normal((5000, 32))
    v *= r.uniform(0.9, 1.1, (5000, 1))
    rows = [(k, x.tolist()) for k, x in enumerate(v)] + [(20_000, None), (20_020, [0.0] * 32), (20_040, [float("nan")] + [1.0] * 31), (20_060, [None] + [1.0] * 31), (20_080, [])]
    frame = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got, recall, share = _forest_recall(frame, v)
    assert set(got) == set(range(0, 5000, 20)) and recall >= 0.95 and share < 0.2
    few = ann_forest.nearest(frame.where("vec_id < 5"), "vec_id % 20 = 0").collect()
    assert sorted(x["vec_id"] for x in few) == [1, 2, 3, 4]
    assert ann_forest.nearest(frame.where("vec_id > 19999"), "vec_id % 20 = 0").count() == 0


def test_forest_recall_on_the_given_vectors(spark):
    for sf in ("0.01", "0.1"):
        frame = spark.read.parquet(f"/root/testdata/sf{sf}/embeddings.parquet")
        vectors = np.array([r["embedding"] for r in frame.orderBy("vec_id").collect()], float)
        assert _forest_recall(frame, vectors)[1] >= 0.9


def test_rows_that_repeat_ids_lack_them_or_are_shorter_take_part(spark):
    rows = [(0, [1.0, 0.0], "a"), (0, [0.0, 2.0], "b"), (1, [3.0], "c"), (1, [3.0], "c"), (None, [2.0, 1.0], "d"), (20, [0.0, 1.0, 5.0], "e")]
    frame = spark.createDataFrame(rows, "vec_id long, embedding array<double>, row string").withColumns({"v": F.lit(1), "score": F.lit("x"), "asking": F.lit(2)})
    got = sorted((x["query_id"], x["rank"], -1 if x["vec_id"] is None else x["vec_id"], x["score"]) for x in ann_forest.nearest(frame, "vec_id % 20 = 0").collect())
    first = [(1, 1, 3.0), (2, 1, 3.0), (3, -1, 2.0), (4, 0, 0.0), (5, 20, 0.0)]
    second = [(1, 20, 2.0), (2, -1, 2.0), (3, 0, 0.0), (4, 1, 0.0), (5, 1, 0.0)]
    third = [(1, 0, 2.0), (2, -1, 1.0), (3, 0, 0.0), (4, 1, 0.0), (5, 1, 0.0)]
    assert got == sorted([(0, *x) for x in first + second] + [(20, *x) for x in third])


def test_shards_and_blocks_meet(spark, monkeypatch):
    monkeypatch.setattr(ann_forest, "SHARD", 50)
    monkeypatch.setattr(ann_forest, "BLOCK", 2)
    frame = spark.createDataFrame([(k, [1.0, 2.0]) for k in range(400)] + [(500, [1.0, 2.1])], "vec_id long, embedding array<double>")
    got = defaultdict(list)
    for x in ann_forest.nearest(frame, "vec_id % 50 = 0", k=3).orderBy("rank").collect():
        got[x["query_id"]].append(x["vec_id"])
    assert got == {k: [500, *[i for i in range(3) if i != k][:2]] for k in range(0, 400, 50)} | {500: [0, 1, 2]}


def test_language_equals_a_plain_computation(docs):
    import zstandard

    dictionaries = lang_id.learn(docs)
    letters = lambda t: lang_id.regex.sub(r"[^\p{L}\p{M}]+", " ", t or "").strip().lower().encode()
    for lang, content in dictionaries:  # all rows are within the sample here, so the pieces of least hash are known
        pieces = {p for r in docs.collect() if r["lang"] == lang and zlib.crc32(str(r["doc_id"]).encode()) % 3 != 1 for p in lang_id.pieces(letters(r["text"]))}
        least = sorted(pieces, key=lambda p: (xxhash.xxh64_intdigest(p) >> 1, p))[: lang_id.DICTIONARY // lang_id.PIECE]
        assert content == b" ".join(least)[: lang_id.DICTIONARY]
    texts = [letters(r["text"]) for r in docs.collect()]
    assert all(b" ".join(lang_id.pieces(x)) == x for x in texts)
    for r in docs.limit(60).collect():
        data, size = letters(r["text"]), {}
        for lang, content in dictionaries:
            c = zstandard.ZstdCompressor(level=lang_id.LEVEL, dict_data=zstandard.ZstdCompressionDict(content, dict_type=zstandard.DICT_TYPE_RAWCONTENT), write_checksum=False, write_content_size=False, write_dict_id=False)
            size[lang] = 0
            for at in range(0, len(data), lang_id.BLOCK):
                block = data[at : at + lang_id.BLOCK]
                starts = [k + 1 for k, x in enumerate(block) if x == 32 and k + 1 < len(block)][: lang_id.WINDOWS]
                size[lang] += sum(len(c.compress(x)) - 9 for x in [block, *(block[k : k + lang_id.WINDOW] for k in starts)])
        first, second = sorted((n, lang) for lang, n in size.items())[:2]
        lang, _, rejected = lang_id.classify(r["text"], dictionaries)
        assert lang == first[1] and rejected == (1 - first[0] / second[0] <= lang_id.MARGIN)


def test_only_letters_make_a_language(docs):
    dictionaries = lang_id.learn(docs)
    assert {lang_id.classify(t, dictionaries)[0] for t in ("½² Ⅷ ٣", "12 _ --", "\u0301", "", None)} == {"und"} != {lang_id.classify("a", dictionaries)[0]}
    long = "".join(r["text"] + " " for r in docs.where("lang = 'en'").limit(40).collect()) * 20
    assert lang_id.classify(long, dictionaries)[0] == "en"


def test_language_rejects_mixed_and_unknown_texts():
    r = random.Random(5)
    word = lambda letters: "".join(r.choice(letters) for _ in range(r.randint(3, 8)))
    known = [[word("abcdefghijkl") for _ in range(300)], [word("lmnopqrstuvw") for _ in range(300)]]
    text = lambda words, n=120: " ".join(r.choice(words) for _ in range(n))
    dictionaries = tuple((name, text(words, 4000).encode()) for name, words in zip(("x", "y"), known, strict=True))
    clean = [(name, lang_id.classify(text(words), dictionaries)) for name, words in zip(("x", "y"), known, strict=True) for _ in range(20)]
    assert all(got[0] == name and not got[2] for name, got in clean)
    mixed = [lang_id.classify(" ".join(text(known[k % 2], 10) for k in range(20)), dictionaries) for _ in range(20)]
    foreign = [lang_id.classify(" ".join(word("бвгджзклмн") for _ in range(120)), dictionaries) for _ in range(20)]
    assert np.mean([x[2] for x in mixed]) > 0.2 and all(x[2] for x in foreign)

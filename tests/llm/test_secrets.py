import base64
import bisect
import collections
import hashlib
import math
import random
import re
import time

import numpy as np

from focusmatch.llm import secrets as S
from focusmatch.llm.q_secrets import op6_secret_scan


def plain_base(text):
    """The definition, written out: leftmost non-overlapping per kind, failing matches dropped."""
    text, out = text or "", []
    for k, (pattern, ok) in enumerate(
        [
            (r"""([Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd]|[Pp][Aa][Ss][Ss][Ww][Dd]|[Ss][Ee][Cc][Rr][Ee][Tt]|[Tt][Oo][Kk][Ee][Nn]|[Aa][Pp][Ii]_?[Kk][Ee][Yy])["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", lambda m: len(m[2]) >= 6),
            (r"AKIA[A-Z0-9]+", lambda m: len(m[0]) >= 20),
            (r"[0-9a-f]+", lambda m: len(m[0]) >= 24),
        ]
    ):
        out += [(m.start(), k, m.end()) for m in re.finditer(pattern, text) if ok(m)]
    return sorted(out)


ODD = [
    "secret:token: abcdefghi", "TOKEN = 'abcdef'", "api_key=abcde", "apikey: 0123456789abcdef0123456789", "toKen=abcdefgh", "paſſword=abcdefgh",
    "AKIA" + "Z" * 16 + " AKIA" + "Z" * 15, "é日 token=" + "f" * 40, "secret=token=password=x", "token\n=abcdefg", "", "password  :  \"" + "aB3" * 9,
]


def test_query_against_definition(spark):
    sf = "/root/testdata/sf0.01"
    docs = {r.doc_id: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    got = op6_secret_scan(spark, sf).collect()
    assert len(got) == len(docs)
    for r in got:
        base = plain_base(docs[r.doc_id])
        line = ",".join(f"{S.KINDS[k]}:{s}:{e}" for s, k, e in base)
        assert r.base_sha256 == hashlib.sha256(line.encode()).hexdigest()
        assert [r.n_assign, r.n_access, r.n_hex] == [sum(k == j for _, k, _ in base) for j in range(3)]
        assert set(line.split(",")) <= set(r.spans.split(","))


def test_base_patterns():
    for text in ODD:
        assert S.base_spans(text) == plain_base(text), text


def text_pairs(n=200_000, seed=3):
    """Neighbours in made-up running text: words of uneven letters, some capitals, some numbers."""
    rnd = random.Random(seed)
    letters = "eeeeeeeeeeeetttttttttaaaaaaaaooooooooiiiiiiinnnnnnnsssssshhhhhhrrrrrrddddllllcccuuummmwwffggyyppbbvkxqjz"
    words = []
    while n > 0:
        w = "".join(rnd.choice(letters) for _ in range(rnd.randint(2, 11)))
        w = rnd.choice([w, w, w, w.capitalize(), w.upper() if len(w) < 4 else w, str(rnd.randint(1, 2030))])
        words.append(w)
        n -= len(w)
    return " ".join(words)


BATTERY = S.Battery(S.count_pairs(text_pairs()))


def test_battery_tells_random_from_text():
    rnd = random.Random(4)
    passed = 0
    for _ in range(400):
        token = base64.b64encode(rnd.randbytes(30)).decode()
        passed += BATTERY.chance(token) < 1e-4
    assert passed > 340
    for token in ["abcabcabcabcabcabcabcabcabcabcabcabc", "aaaaaaaaaaaaaaaaaaaaaaaa", "thequickbrownfoxjumpsoverthelazydog", "ThisIsAVeryLongCamelCaseIdentifierName", "0000000000000000000000001", "/usr/local/share/applications/defaults", "0123456789abcdef" * 3]:
        assert BATTERY.chance(token) > 1e-4, token


def test_each_encoding_is_found_from_some_length_on():
    rnd = random.Random(6)
    for name, length in {"hex": 24, "HEX": 96, "lower": 256, "UPPER": 256, "base32": 32, "lower36": 128, "UPPER36": 32, "base62": 32, "base64": 32, "base64url": 32, "digits": 1024}.items():
        found = sum(BATTERY.chance("".join(rnd.choices(S.ALPHABETS[name], k=length))) < 1e-5 for _ in range(100))
        print(name, length, found)
        assert found >= 80, (name, length, found)


def test_chances_hold_under_running_text():
    # tokens drawn letter by letter as the text's letters are: few have small chances
    rnd = random.Random(7)
    counts = S.count_pairs(text_pairs()).reshape(S.WIDE, S.WIDE)
    for name in ("lower", "digits", "hex", "base62"):
        at = [S.LETTERS.index(c) for c in S.ALPHABETS[name]]
        own = counts[:, at][at].astype(float)
        step = [row / row.sum() if row.sum() else None for row in own]
        for length in (16, 40):
            chances = []
            for _ in range(1500):
                code = rnd.choices(range(len(at)), own.sum(1))[0]
                codes = [code]
                while len(codes) < length:
                    if step[codes[-1]] is None:
                        break
                    codes.append(rnd.choices(range(len(at)), step[codes[-1]])[0])
                token = "".join(S.ALPHABETS[name][c] for c in codes)
                if len(token) == length and S.encoding_of(token)[0] == name:
                    chances.append(BATTERY.chance(token))
            if len(chances) > 300:
                for level in (0.1, 0.01):
                    assert sum(c <= level for c in chances) <= 2 * level * len(chances) + 4, (name, length, level)


def test_tails():
    rnd = random.Random(9)
    assert abs(S.gamma_below(1, 2.0) - (1 - math.exp(-2))) < 1e-10 and abs(S.gamma_below(0.5, 3.0) - math.erf(3**0.5)) < 1e-9
    assert abs(S.binomial_tails(10, 3, 0.5)[0] - 176 / 1024) < 1e-12
    # pairs of equal characters among 16 of 62: simulated against the approximation, both tails
    draws = sorted(sum(v * (v - 1) // 2 for v in collections.Counter(rnd.choices(range(62), k=16)).values()) for _ in range(40_000))
    for pairs in range(0, 7):
        low, high = S.even_tails(16, pairs, 1 / 62, 1 / 62 / 62)
        assert abs(low - bisect.bisect_right(draws, pairs) / 40_000) < 0.04, pairs
        assert abs(high - 1 + bisect.bisect_left(draws, pairs) / 40_000) < 0.04, pairs


def plain_spans(texts, rate):
    """The method over all texts at once, with sorted chances instead of bins and files."""
    pairs = sum((S.count_pairs(t) for t in texts), np.zeros(S.WIDE**2, np.int64))
    battery, bands, spans = S.Battery(pairs), {}, []
    for i, t in enumerate(texts):
        base = plain_base(t)
        spans.append({(s, k, e) for s, k, e in base})
        for m in re.finditer(r"[A-Za-z0-9+/_-]{16,}", t):
            if all(m.end() <= s or m.start() >= e for s, _, e in base):
                bands.setdefault(len(m[0]).bit_length(), []).append((battery.chance(m[0]), i, m.start(), m.end()))
    for rows in bands.values():
        rows.sort()
        last = max((k for k in range(len(rows)) if rows[k][0] <= rate * (k + 1) / len(rows)), default=-1)
        for _, i, s, e in rows[: last + 1]:
            spans[i].add((s, 3, e))
    return [sorted(x) for x in spans]


def test_spans_against_brute_force(spark):
    rnd = random.Random(12)
    texts = []
    for i in range(240):
        words = text_pairs(1500, i).split()
        for _ in range(rnd.choice([0, 0, 1, 3])):
            token = rnd.choice([rnd.randbytes(20).hex().upper(), base64.b64encode(rnd.randbytes(45)).decode(), "".join(rnd.choices("etaoinshrdlu", k=rnd.randint(16, 70))), "token=" + rnd.randbytes(9).hex(), rnd.randbytes(10).hex()])
            words.insert(rnd.randrange(len(words)), token)
        texts.append(" ".join(words))
    texts += texts[:7] + ["", "x" * 300]
    got = S.secret_spans(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(9), 0.01).collect()
    want = plain_spans(texts, 0.01)
    assert sum(len(x) for x in want) > 150
    extra = 0
    for r in got:
        mine = [(s.start, s.kind, s.end) for s in r.spans]
        assert set(mine) <= set(want[r.doc_id])  # bins err to the safe side
        extra += len(want[r.doc_id]) - len(mine)
    assert extra <= 2


def test_random_tokens_found_and_clean_text_left(spark):
    rnd = random.Random(8)
    rows, planted = [], {}
    for i in range(300):
        words = ["".join(rnd.choice("etaoinshrdlu") for _ in range(rnd.choice([4, 7, 18, 30]))) for _ in range(40)]
        if i % 10 == 0:
            planted[i] = base64.b64encode(rnd.randbytes(36)).decode().replace("=", "")
            words[20] = planted[i]
        rows.append((i, " ".join(words), 1))
    got = S.secret_spans(spark.createDataFrame(rows, "doc_id long, text string, base int")).collect()
    hits = {r.doc_id: [rows[r.doc_id][1][s.start : s.end] for s in r.spans] for r in got if r.spans}
    assert hits.keys() <= planted.keys()
    assert sum(hits.get(i) == [t] for i, t in planted.items()) >= 27


def test_nulls_and_empty(spark):
    docs = spark.createDataFrame([(1, None, 2), (None, "token=abcdefgh", 2), (3, "", 2), (3, "", 2), (4, "x" * 200_000, 2)], "doc_id long, text string, spans int")
    got = S.secret_spans(docs).collect()
    assert sorted(len(r.spans) for r in got) == [0, 0, 0, 0, 1]
    assert S.secret_spans(docs.limit(0)).collect() == []
    assert S.redact("ab token=xyz cd", [(3, 12), (9, 12)], "<>") == "ab <> cd"


def test_redaction_keeps_columns_and_rows(spark):
    rows = [(1, "a token=abcdefgh b", 18, 5, [1]), (1, "a token=abcdefgh b", 18, None, None), (None, None, None, 1, [2]), (2, "clean", 5, 2, [])]
    docs = spark.createDataFrame(rows, "doc_id long, text string, n_chars long, row int, base array<int>")
    got = S.redact_documents(docs)
    assert got.columns == docs.columns
    assert sorted(map(tuple, got.collect()), key=repr) == sorted([(1, "a <secret> b", 12, 5, [1]), (1, "a <secret> b", 12, None, None), (None, None, None, 1, [2]), (2, "clean", 5, 2, [])], key=repr)
    assert S.redact_documents(docs.limit(0)).collect() == []


def test_many_tokens_in_one_text_take_time_in_proportion():
    took = []
    for n in (4000, 16000):
        text = ("token=abcdefgh " + "thequickbrownfoxjumps ") * n
        began = time.time()
        assert len(S.other_tokens(text, S.base_spans(text))) == n
        took.append(time.time() - began)
    assert took[1] < 12 * took[0] + 0.1

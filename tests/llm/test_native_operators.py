"""PII surrogates, decontamination, URL verdicts, archives and code search."""

import base64
import hashlib
import random
import re

import duckdb
import numpy as np
import pyarrow as pa
import pytest
import zstandard
from pyspark.sql import functions as F

from seqclean.llm import decontaminate as dec
from seqclean.llm import hamming_search, pii_surrogates as pii, registry, url_filter, warc_zstd
from seqclean.llm.common import table

SF = "/root/testdata/sf0.01"


@pytest.mark.parametrize("name", sorted(registry.ORACLE_SQL))
def test_oracle(spark, name):
    con = duckdb.connect()
    for t in ("documents", "pages", "benchmark", "embeddings"):
        con.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    df = registry.QUERIES[name](spark, SF)
    cols = sorted(df.columns)
    got = sorted((tuple(r[c] for c in cols) for r in df.collect()), key=repr)
    res = con.execute(registry.ORACLE_SQL[name])
    names = [d[0] for d in res.description]
    assert sorted(names) == cols
    at = [names.index(c) for c in cols]
    want = sorted((tuple(r[i] for i in at) for r in res.fetchall()), key=repr)
    assert len(want) > 0 and got == want


# -- personal data


def rewritten(spark, texts, key="k"):
    df = spark.createDataFrame([(i, t, "x") for i, t in enumerate(texts)], "doc_id long, text string, n_entities string")
    return {r["doc_id"]: r for r in pii.replace_pii(df, key).collect()}


def luhn(s):
    d = [int(c) for c in s][::-1]
    return sum(x if k % 2 == 0 else (2 * x - 9 if x > 4 else 2 * x) for k, x in enumerate(d)) % 10 == 0


def test_surrogates_keep_format_and_coreference(spark):
    texts = [
        "Mail Ann.Lee-7@Mail2.example.com now, or ann.lee-7@mail2.example.com.",
        "+1 (499) 555-6503%%% and 97.51.17.173, 4111 1111 1111 1111; 4111111111111111 or 9807915762804490",
        'token = "1eb9c654e721b4f812088970e66a6345cee33dd6" TOKEN = "99A9A9ECF9C9B99FE9999999B9B99BC9"',
        "Frau Anna Schmidt met Mr. John Smith. Mr. Smith left. Госпожа Анна Иванова.",
        "Nothing here, 12 apples at 3.5 on 2024-01-02, v1.2.3.4.5.", None, "", "+1 (499) 555-6503",
    ]
    got = rewritten(spark, texts)
    a, b, c, d = (got[i]["text"] for i in range(4))
    m = re.fullmatch(r"Mail ([A-Z][a-z]{2}\.[A-Z][a-z]{2}-\d@[A-Z][a-z]{3}\d\.[a-z]{7}\.com) now, or (\S+)\.", a)
    assert m and m[1].lower() == m[2] and m[2] != "ann.lee-7@mail2.example.com"
    m = re.fullmatch(r"(\+1 \(\d{3}\) \d{3}-\d{4})%%% and (\d\d\.\d\d\.\d\d\.\d{3}), (4\d{3} \d{4} \d{4} \d{4}); (4\d{15}) or (9\d{15})", b)
    assert m and m[3].replace(" ", "") == m[4] and luhn(m[4]) and got[7]["text"] == m[1] != "+1 (499) 555-6503"
    assert luhn("9807915762804490") == luhn(m[5]) or m[5] != "9807915762804490"
    assert re.fullmatch(r'token = "[0-9a-f]{40}" TOKEN = "[0-9A-F]{32}"', c) and "1eb9c654" not in c
    m = re.fullmatch(r"Frau (\w+) (\w{7}) met Mr\. (\w+) (\w{5})\. Mr\. (\w{5}) left\. Госпожа (\w+) ([А-Я][а-я]{6})\.", d)
    assert m and m[1] in pii.GIVEN["latin", "f"] and m[3] in pii.GIVEN["latin", "m"] and m[4] == m[5] and m[6] in pii.GIVEN["cyrillic", "f"]
    assert [got[i]["text"] for i in (4, 5, 6)] == texts[4:7] and [got[i]["n_entities"] for i in range(8)] == [2, 5, 2, 4, 0, 0, 0, 1]
    assert rewritten(spark, texts, "other")[0]["text"] != a and rewritten(spark, texts)[1]["text"] == b


def pairs_of(texts, got):
    """Entities as written to what stands in their places."""
    out = {}
    for i, t in enumerate(texts):
        old, new = re.compile(t[1]).findall(t[0]), re.compile(t[1]).findall(got[i]["text"])
        assert len(old) == len(new)
        for x, y in zip(old, new):
            assert out.setdefault(x, y) == y
    return out


@pytest.mark.parametrize("literal,rounds", [(500, 8), (0, 8), (500, 1)])
def test_surrogates_stay_distinct_where_room_is_short(spark, monkeypatch, literal, rounds):
    monkeypatch.setattr(pii, "LITERAL_ATTEMPTS", literal)
    monkeypatch.setattr(pii.later_attempts, "__defaults__", (rounds,))
    ips = [f"{a}.{b}.7.8" for a in range(1, 10) for b in range(1, 10)]
    ips = random.Random(5).sample([f"{a}.{b}.{c}.{d}" for a in range(1, 10) for b in range(1, 10) for c in range(1, 10) for d in range(1, 4)], 600) + ips
    ips = list(dict.fromkeys(ips))
    texts = [(f"at {x} and {y}.", r"[\d.]+\d") for x, y in zip(ips, ips[1:])]
    pairs = pairs_of(texts, rewritten(spark, [t for t, _ in texts]))
    assert len(set(pairs.values())) == len(pairs) and not set(pairs.values()) & set(pairs)
    assert all(0 <= int(o) <= 255 for v in pairs.values() for o in v.split("."))


def test_surrogates_at_every_attempt_keep_their_kind(spark, monkeypatch):
    """With clashes all along, numbers take over; they are distinct, valid and of the kind."""
    monkeypatch.setattr(pii.later_attempts, "__defaults__", (1,))
    monkeypatch.setattr(pii, "_swap", lambda c, dice, alphabets: c)
    texts = ["ann@x.org bob@y.org", "+1 (499) 555-6503 (499) 555-6503", "4111 1111 1111 1111 9807915762804490", "token=aaaaaaaaaaaaaaaaaaaaaaaa TOKEN=bbbbbbbbbbbbbbbbbbbbbbbb", "Mr Li, Mr Wu, Госпожа Ли", "İő@őő.hu"]
    got = rewritten(spark, texts)
    assert re.fullmatch(r"person(\d+)@example\.org person(\d+)@example\.org", got[0]["text"]) and len(set(got[0]["text"].split())) == 2
    assert re.fullmatch(r"\+999 \d{4} \d{4} \d{4} \+999 \d{4} \d{4} \d{4}", got[1]["text"])
    a, b = got[2]["text"].split()
    assert a != b and luhn(a) and luhn(b)
    assert re.fullmatch(r"token=[0-9a-f]{32} TOKEN=[0-9a-f]{32}", got[3]["text"]) and re.fullmatch(r"Mr [A-Z][a-j]+, Mr [A-Z][a-j]+, Госпожа [А-Я][а-я]+", got[4]["text"])
    assert got[5]["text"].startswith("person") and not any(old in got[i]["text"] for i, old in enumerate(("ann", "555", "4111", "aaaa", "Li", "ő")))


def test_addresses_that_start_like_a_keyword(spark):
    """A keyword needs ``=`` or ``:``; else its letters are those of an address."""
    texts = ["apinto@example.org", "access.desk@example.org access.desk2@example.org", "tokens@mail.example.com", "passwd@a.de secret@a.de", "api-key@a.de", "api_key: 0123456789abcdef0123 and password='AbCdEfGhIjKlMnOpQrSt'"]
    got = rewritten(spark, texts)
    assert [got[i]["n_entities"] for i in range(6)] == [1, 2, 1, 2, 1, 2]
    for i, t in enumerate(texts[:5]):
        old, new = t.split(), got[i]["text"].split()
        assert len(old) == len(new) == len(set(new)) and not set(old) & set(new) and all("@" in x for x in new)
    assert re.fullmatch(r"api_key: [0-9a-f]{20} and password='[A-Za-z]{20}'", got[5]["text"]) and "0123456789" not in got[5]["text"]


def test_surnames_keep_coreference_and_whole_names_stay_distinct(spark):
    r = random.Random(9)
    word = lambda: "".join(r.choice("abcdefghijklm") for _ in range(7)).capitalize()
    givens = sorted({word() for _ in range(100)})
    texts = [f"Mr {g} Abcdef and Mr Abcdef; Frau {g} Bcdefg" for g in givens]
    got = rewritten(spark, texts)
    seen = [re.fullmatch(r"Mr (\S+) (\w{6}) and Mr (\w{6}); Frau (\S+) (\w{6})", got[i]["text"]).groups() for i in range(len(texts))]
    assert {(s[1], s[2], s[4]) for s in seen} == {(seen[0][1], seen[0][1], seen[0][4])} and seen[0][1] not in ("Abcdef", "Bcdefg")
    assert len({s[0] for s in seen}) == len({s[3] for s in seen}) == len(givens)
    both = rewritten(spark, ["Mr John Smith, Ms John Smith, Dr. John Smith, Mr SMITH", "Dr Kim Lee and Mrs Kim Lee", "Mr Tom Ray; Dr Tom Ray"])
    given, surname = re.fullmatch(r"Mr (\w+) (\w{5}), .*", both[0]["text"]).groups()
    assert both[0]["text"] == f"Mr {given} {surname}, Ms {given} {surname}, Dr. {given} {surname}, Mr {surname.upper()}" and given in pii.GIVEN["latin", "n"]
    a, b = re.fullmatch(r"Dr (\w+ \w+) and Mrs (\w+ \w+)", both[1]["text"]).groups()
    assert a == b and a.split()[0] in pii.GIVEN["latin", "f"]
    assert re.fullmatch(r"Mr (\w+) (\w+); Dr \1 \2", both[2]["text"])


def test_surrogates_leave_other_columns_and_take_long_texts(spark):
    long = ("word " * 200_000) + "ann.lee@example.org" + " Mr " + "-".join(["Ab"] * 2_000) + " a@" + "b." * 3_000 + "org"
    df = spark.createDataFrame([(1, long, "k", "o", "m", "x"), (1, long, "k", "o", "m", "x"), (2, None, None, None, None, None)], "doc_id long, text string, known_entities string, Own_Attempts string, text_mark string, n_entities string")
    got = pii.replace_pii(df, "k").collect()
    assert got[0].asDict().keys() == {*df.columns} and [r["known_entities"] for r in got if r["doc_id"] == 1] == ["k", "k"]
    one, two = (r for r in got if r["doc_id"] == 1)
    assert one == two and (one["Own_Attempts"], one["text_mark"]) == ("o", "m") and "ann.lee" not in one["text"] and one["text"].startswith("word word") and one["n_entities"] >= 2


def test_surrogates_equal_a_plain_version(spark):
    """What is replaced, against a plain pass over the texts: all else stays, equal entities stay equal and different ones different."""
    r = random.Random(4)
    pool = ["ann@x.org", "ANN@x.org", "bob.b@mail.example.com", "10.0.0.1", "10.0.0.2", "+1 (499) 555-6503", "(499) 555-6503", "4111 1111 1111 1111", "4111111111111111", "123-45-6789", "api_key=0123456789abcdef0123456789abcdef"]
    norm = lambda e: e.lower() if "@" in e else e if "." in e else ("+" if e[0] == "+" else "") + re.sub(r"[^0-9A-Za-z]", "", e)
    texts = []
    for _ in range(60):
        some = [r.choice(pool) for _ in range(r.randint(0, 5))]
        texts.append(([*some], " ; ".join(["start", *some, "end"])))
    got = rewritten(spark, [t for _, t in texts])
    pairs = {}
    for i, (some, text) in enumerate(texts):
        new = got[i]["text"].split(" ; ")
        assert new[0] == "start" and new[-1] == "end" and len(new) == len(some) + 2 and got[i]["n_entities"] == len(some)
        for x, y in zip(some, new[1:-1]):
            assert x != y and len(x) == len(y) and pairs.setdefault(norm(x), norm(y)) == norm(y)
    assert len(set(pairs.values())) == len(pairs) and not set(pairs) & set(pairs.values())


def test_surrogates_of_given_documents(spark):
    docs = table(spark, SF, "documents")
    got = {r["doc_id"]: r for r in pii.replace_pii(docs, "k").collect()}
    plain = re.compile(r"[\w.+-]+@[\w-]+\.[\w.-]+\w|\+1 \(\d{3}\) \d{3}-\d{4}|\b\d{16}\b|\b\d{1,3}(?:\.\d{1,3}){3}\b")
    hits = 0
    for d in docs.collect():
        found = plain.findall(d["text"])
        hits += len(found)
        assert not any(x in got[d["doc_id"]]["text"] for x in found)
        if not found and "oken" not in d["text"] and "OKEN" not in d["text"]:
            assert got[d["doc_id"]]["text"] == d["text"]
    assert hits > 50
    assert pii.replace_pii(docs.limit(0), "k").collect() == []


# -- decontamination


def brute_pairs(docs, items, n=5, num=80, den=100):
    def w(t):
        return [x for x in re.split(r"[\W_]+", (t or "").lower()) if x]

    out = set()
    for i, t in items:
        q = w(t)
        k = min(n, len(q))
        own = {tuple(q[j : j + k]) for j in range(len(q) - k + 1)} if q else set()
        for d, s in docs:
            v = w(s)
            have = own & {tuple(v[j : j + k]) for j in range(len(v) - k + 1)}
            if own and den * len(have) >= num * len(own) and d is not None and s is not None:
                out.add((d, i, len(have), len(own)))
    return out


@pytest.mark.parametrize("hashes,limit", [(48, 1_000_000), (4, 0)])
def test_containment_equals_brute_force(spark, monkeypatch, hashes, limit):
    monkeypatch.setattr(dec, "HASHES", hashes)
    monkeypatch.setattr(dec, "BROADCAST_SHINGLES", limit)
    monkeypatch.setattr(dec, "BROADCAST_IDS", limit)
    r = random.Random(3)
    word = lambda: "".join(r.choice("abcdé") for _ in range(r.randint(2, 5)))
    items = [(i, " ".join(word() for _ in range(r.randint(6, 50)))) for i in range(30)] + [(40, "one two"), (41, "Solo!"), (42, ""), (43, None), (44, " ".join("w%d" % k for k in range(9)))]
    docs = [(None, items[0][1]), (900, None), (901, ""), (902, "ONE, two"), (903, "solo"), (904, "  ".join(t for _, t in items if t))]
    for d in range(60):
        own = [word() for _ in range(r.randint(0, 300))]
        if d % 2:
            part = r.choice(items[:30])[1].split()
            cut = r.randint(0, len(part) // 3)
            own[5:5] = [x.upper() + "!!" for x in part[cut:]] if d % 3 else part[: len(part) - cut]
        docs.append((d, " ".join(own)))
    docs.append(docs[-1])
    df = spark.createDataFrame([(a, b, 1) for a, b in docs], "doc_id long, text string, h int")
    it = spark.createDataFrame([(a, b, 1) for a, b in items], "item_id long, text string, h int")
    want = brute_pairs(docs, items)
    assert len(want) > 20 and {tuple(x) for x in dec.contaminated_pairs(df, it).collect()} == want
    bad = {x[0] for x in want}
    assert sorted(map(str, (x["doc_id"] for x in dec.decontaminate(df, it).collect()))) == sorted(str(a) for a, _ in docs if a not in bad)
    assert dec.contaminated_pairs(df.limit(0), it).collect() == [] == dec.contaminated_pairs(df, it.limit(0)).collect()


# -- URLs


def test_url_verdicts(spark, monkeypatch):
    rows = [
        (1, "http://A.Example.ORG/es/x?y"), (2, "https://example.org/en/123#t"), (3, "https://badexample.org/es/"), (4, "ftp://com/fr/"), (5, None), (6, "example.org/es/"),
        (7, "http://spam.net"), (8, "http://www.spam.net/a"), (9, "http://x.net/bad/page?q=1"), (10, "http://x.net/bad/page/"), (11, "://"), (12, "http://com.fr/de/"), (12, "http://com.fr/de/"),
        (None, "http://b.com/DE/"), (13, "http://b.com/de/\nx"), (14, "a://b://c/d"),
    ]
    pages = spark.createDataFrame([(i, u, "z", 1) for i, u in rows], "page_id long, url string, host string, key int")
    rules = spark.createDataFrame(registry.URL_RULES, "host string, path string, verdict string")
    listed = spark.createDataFrame([("spam.net/",), ("x.net/bad/page",), (None,), ("spam.net/",)], "key string")
    want = sorted([
        (1, "a.example.org", "/es/x", "example.org/es/", "block"), (2, "example.org", "/en/123", "example.org/en/1", "block"), (3, "badexample.org", "/es/", "org/", "allow"),
        (4, "com", "/fr/", "com/fr/", "allow"), (5, "", "", None, "allow"), (6, "", "", None, "allow"), (7, "spam.net", "", None, "block"), (8, "www.spam.net", "/a", None, "block"),
        (9, "x.net", "/bad/page", None, "block"), (10, "x.net", "/bad/page/", None, "allow"), (11, "", "", None, "allow"), (12, "com.fr", "/de/", None, "allow"), (12, "com.fr", "/de/", None, "allow"),
        (None, "b.com", "/DE/", None, "allow"), (13, "b.com", "/de/\nx", "com/de/", "block"), (14, "b:", "//c/d", None, "allow"),
    ], key=str)
    for limit, most in ((100_000, 1 << 18), (0, 1)):
        monkeypatch.setattr(url_filter, "BROADCAST_ENTRIES", limit)
        monkeypatch.setattr(url_filter, "BROADCAST_SETS", limit)
        monkeypatch.setattr(url_filter, "MOST_BLOCKS", most)
        assert sorted((tuple(r) for r in url_filter.judge_urls(pages, rules, listed).collect()), key=str) == want
    assert url_filter.judge_urls(pages.limit(0), rules, listed).collect() == []
    assert {r["verdict"] for r in url_filter.judge_urls(pages, rules.limit(0), listed.limit(0)).collect()} == {"allow"}


def test_url_filter_holds_back_what_is_not_listed(spark):
    """A listing of many blocks: all listed sites are found, and few others pass the filter."""
    listed = spark.range(3_000).selectExpr("concat('site', id, '.net/') as key")
    pages = spark.range(6_000).selectExpr("id as page_id", "concat('http://www.site', id, '.net/a/', id) as url")
    rules = spark.createDataFrame([("net", "/a/7", "allow")], "host string, path string, verdict string")
    got = {r["page_id"]: r for r in url_filter.judge_urls(pages, rules, listed).collect()}
    assert all(got[i]["verdict"] == ("allow" if str(i).startswith("7") or i >= 3_000 else "block") for i in range(6_000))
    words = url_filter.bloom_words(listed, 200)
    passing = sum(all(r) for r in pages.select(*[(F.element_at(words, url_filter._block(F.concat(F.lit("other"), "url"), 200) * 4 + (j + 1)).bitwiseAND(m) != 0) for j, m in enumerate(url_filter._masks(F.concat(F.lit("other"), "url")))]).collect())
    assert passing < 60


# -- archives


def test_archive_round_trip(spark, tmp_path, monkeypatch):
    rows = [(1, "http://a/", "same"), (2, None, "same"), (3, "b\r\nX: y", "WARC/1.1\r\n\r\nfalse é"), (4, "c", None), (5, "d", ""), (None, "e", "same"), (2, None, "same"), (6, "f", "long " * 60_000)]
    pages = spark.createDataFrame([(*r, 1) for r in rows], "page_id long, url string, html string, sha1 int")

    def expect(least):
        top = {}
        for i, _, h in rows:
            top[h or ""] = max(top.get(h or "", -1), -1 if i is None else i)
        out = []
        for i, _, h in rows:
            raw = (h or "").encode()
            best = top[h or ""] if len(raw) >= least else i
            out.append((i, len(raw), base64.b32encode(hashlib.sha1(raw).digest()).decode(), "response" if i == best else "revisit", None if i == best else best))
        return sorted(out, key=str)

    for least, limit in ((0, 500_000), (5, 500_000), (0, 0), (5, 0)):
        monkeypatch.setattr(warc_zstd, "BROADCAST_DIGESTS", limit)
        folder = f"file://{tmp_path}/out{least}" + ("-dealt" if not limit else "")
        got = warc_zstd.archive_round_trip(pages, least, folder)
        assert sorted((tuple(r) for r in got.collect()), key=str) == expect(least)
    name = next((tmp_path / "out0").glob("*.zst"))
    raw = name.read_bytes()
    assert int.from_bytes(raw[:4], "little") == 0x184D2A5D
    size = int.from_bytes(raw[4:8], "little")
    press = zstandard.ZstdDecompressor(dict_data=zstandard.ZstdCompressionDict(raw[8 : 8 + size]))
    assert press.decompress(raw[8 + size :]).startswith(b"WARC/1.1\r\n")  # the first frame is one record
    assert warc_zstd.archive_round_trip(pages.limit(0)).collect() == []
    with pytest.raises(pa.ArrowInvalid):
        warc_zstd.file_system("nostore://x/y")


def test_archive_dictionary_and_new_files(monkeypatch, tmp_path):
    monkeypatch.setattr(warc_zstd, "FILE_BYTES", 20_000)
    rng = random.Random(1)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(6))
    head = " ".join(word() for _ in range(60))
    writer, files = warc_zstd.ArchiveWriter(f"file://{tmp_path}", 0), []
    payloads = [(head + " ".join(word() for _ in range(20))).encode() for _ in range(900)]
    for i, p in enumerate(payloads):
        files += writer.add(warc_zstd.make_record(i, "u", p, "D", None))
    files += writer.end()
    assert len(files) > 1 and sum(f[1] for f in files) == 900
    back = [b.partition(b"\r\n\r\n")[2] for f in files for _, b in warc_zstd.read_records(writer.fs, f"{tmp_path}/{f[0]}")]
    assert back == payloads


# -- code search


def brute_top(codes, queries, k):
    out = set()
    for q, c in queries:
        near = sorted((bin((c ^ d) & (2**64 - 1)).count("1"), i) for i, d in codes if i != q)[:k]
        out |= {(q, r + 1, i, d) for r, (d, i) in enumerate(near)}
    return out


@pytest.mark.parametrize("bits,base,least", [(64, 1_000_000, 16), (64, 0, 8), (20, 1_000_000, 5)])
def test_topk_equals_brute_force(spark, monkeypatch, bits, base, least):
    monkeypatch.setattr(hamming_search, "BROADCAST_INDEX", base)
    monkeypatch.setattr(hamming_search, "LEAST_SEGMENT", least)
    r = random.Random(bits + base)
    hot = r.getrandbits(bits)
    codes = [(i, hot if i % 3 == 0 else (hot ^ (1 << r.randrange(bits)) if i % 3 == 1 else r.getrandbits(bits))) for i in range(150)]
    signed = [(i, c - 2**64 if c >= 2**63 else c) for i, c in codes]
    df = spark.createDataFrame(signed, "id long, code long")
    got = hamming_search.hamming_topk(df, df.where("id % 20 = 0"), 7, bits)
    assert {tuple(x) for x in got.collect()} == brute_top(codes, [c for c in codes if c[0] % 20 == 0], 7)


def test_topk_of_ids_with_several_codes(spark):
    """An id counts once, with its smallest distance; its other codes take no other's place."""
    rows = [(0, 0), (20, 1), *((1, (1 << j) - 1) for j in range(12)), (2, 7), (3, 15), (4, 31), (4, 255), (5, 4095), (6, 2**40 - 1), (20, 1), (20, 3)]
    df = spark.createDataFrame(rows, "id long, code long")
    got = {tuple(r) for r in hamming_search.hamming_topk(df, df.where("id % 20 = 0"), 4, 64).collect()}
    want = set()
    for q in (0, 20):
        near = {}
        for own in (c for i, c in rows if i == q):
            for i, c in rows:
                if i != q:
                    near[i] = min(near.get(i, 99), bin(own ^ c).count("1"))
        want |= {(q, r + 1, i, d) for r, (d, i) in enumerate(sorted((d, i) for i, d in near.items())[:4])}
    assert got == want


def test_segments_grow_with_the_number_of_codes():
    assert [len(hamming_search.segments(64, n)) for n in (10, 25_000, 10**6, 10**9)] == [4, 4, 3, 3]
    assert all(sum(w for _, w in hamming_search.segments(b, n)) == b for b in (1, 4, 20, 63, 64) for n in (0, 1, 1000, 10**8))


def test_topk_odd_vectors(spark):
    nan = float("nan")
    rows = [(0, [1.0, -1.0, nan, None]), (1, [1.0, -1.0, 0.0, 0.0]), (2, None), (3, [1.0]), (None, [1.0] * 4), (4, [-1.0] * 4), (4, [-1.0] * 4), (5, [])]
    df = spark.createDataFrame([(*x, 1) for x in rows], "vec_id long, embedding array<double>, code int")
    got = hamming_search.embedding_topk(df, k=3, bits=4)
    assert sorted(map(tuple, got.collect())) == [(0, 1, 1, 0), (0, 2, 4, 1)]
    assert hamming_search.embedding_topk(df.limit(0), k=3, bits=4).collect() == []


def test_plans_of_far_searches_stay_small(spark, monkeypatch):
    """A query far from all codes needs large radii; their masks must not stand in the plans, which the driver keeps."""
    sizes, own = [], hamming_search.stored
    monkeypatch.setattr(hamming_search, "stored", lambda df, name: sizes.append(len(df._jdf.queryExecution().toString())) or own(df, name))
    codes = [(20, 0), *((k, (1 << 63) - 1 - (1 << k)) for k in range(1, 13))]
    df = spark.createDataFrame(codes, "id long, code long")
    got = hamming_search.hamming_topk(df, df.where("id = 20"), 5, 64)
    assert {tuple(x) for x in got.collect()} == brute_top(codes, [codes[0]], 5) and max(sizes) < 60_000

"""Each text operator against brute force, with nulls, empty and long texts, ties, repeated rows, empty tables and clashing names."""

from __future__ import annotations

import base64
import hashlib
import os
import random
import re
import zlib
from collections import Counter, defaultdict
from dataclasses import replace

import numpy as np
import pytest
import xxhash
from compare import bag, views
from pyspark.sql import functions as F

from tallykeep.llm import common, decontaminate, fingerprints, mixing, near_duplicates, passages, queries, secrets, token_records, toxicity, url_filter, warc

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, row long, node long, copies long, gone long, bucket string, key string"
SMALL = "/root/testdata/sf0.001"
MEDIUM = "/root/testdata/sf0.01"


def documents(spark, texts, sources=None):
    rows = [(i, t, None, (sources or [None] * len(texts))[k], None, 1, 2, 3, 4, "b", "k") for k, (i, t) in enumerate(texts)]
    return spark.createDataFrame(rows, SCHEMA)


def odd_texts() -> list[tuple[int | None, str | None]]:
    rng = random.Random(5)
    words = [f"w{i}" for i in range(60)]
    line = lambda n: " ".join(rng.choice(words) for _ in range(n))
    long, passage = line(9000), line(80)
    near = long.split()
    near[100], near[5000] = "other", "words"
    return [
        (1, None), (2, ""), (3, "  \n\t "), (4, "one"), (5, "One TWO three"), (6, "one two THREE"), (7, long), (8, " ".join(near)), (9, long), (10, line(40) + "\n" + passage), (11, passage + " " + line(30)),
        (12, "é漢 Ünï " * 30), (12, "é漢 Ünï " * 30), (13, "password = hunter22 AKIA" + "A1" * 10 + " " + "0af" * 9), (14, line(50)), (None, line(50)), (15, passage + "\x00\x1c" + passage), (-3, "a. b, c.\nd  e"), (16, "x" * 5000),
    ]


@pytest.fixture(scope="module")
def odd(spark):
    return documents(spark, odd_texts()).cache()


@pytest.fixture(scope="module")
def nothing(spark):
    return documents(spark, [])


def split(text, fold=False):
    data = (text or "").encode()
    return (data.lower() if fold else data).split()


# secrets
def base_spans(text):
    found = []
    for m in re.finditer(r"""(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", text or ""):
        if len(m[1]) >= 6:
            found.append((m.start(), 0, "assign", m.end()))
    found += [(m.start(), 1, "access", m.end()) for m in re.finditer("AKIA[A-Z0-9]+", text or "") if len(m[0]) >= 20]
    found += [(m.start(), 2, "hex", m.end()) for m in re.finditer("[0-9a-f]+", text or "") if len(m[0]) >= 24]
    return [(k, a, b) for a, _, k, b in sorted(found)]


def test_secrets(spark, odd, nothing):
    rows = secrets.find_secrets(odd).collect()
    assert len(rows) == odd.count()
    got = sorted(str([(x.kind, x.start, x.end) for x in r.found if x.base]) for r in rows)
    assert got == sorted(str(base_spans(t)) for _, t in odd_texts())
    assert secrets.find_secrets(nothing).count() == 0


def test_secret_automaton_on_random_bytes():
    rng, scanner = random.Random(1), secrets.Scanner()
    bits = ["password", "secret", "TOKEN", "api_key", '"', "'", " ", "=", ":", "abc", "AKIA", "ABCD1234", "0123456789abcdef", "ff", "\n", "é", "-", "ghp_", "-----BEGIN RSA PRIVATE KEY-----"]
    for _ in range(4000):
        text = "".join(rng.choice(bits) for _ in range(rng.randint(0, 14)))
        data = text.encode()
        place = lambda i: len(data[:i].decode())  # noqa: B023, E731
        got = [(scanner.rules[r].kind, place(a), place(b)) for a, r, b in scanner.spans(data) if scanner.rules[r].base]
        assert got == base_spans(text)
    pem = scanner.spans(b"x -----BEGIN RSA PRIVATE KEY----- y")
    assert [(a, scanner.rules[r].kind, b) for a, r, b in pem] == [(2, "pem", 33)]


# mixing
def filled(sizes, weights=(3, 1, 2)):
    order = sorted((s for s in sizes if s is not None)) + ([None] if None in sizes else [])
    weight = {s: weights[i % 3] for i, s in enumerate(order)}
    total, capped = 1.5 * sum(sizes.values()), {}
    while True:
        rest = total - sum(capped.values())
        free = [s for s in order if s not in capped]
        target = {s: rest * weight[s] / sum(weight[x] for x in free) for s in free}
        over = {s: 2.0 * sizes[s] for s in free if target[s] > 2 * sizes[s]}
        if not over:
            return capped | target
        capped |= over


def test_mixing(spark, odd, nothing):
    rng = random.Random(2)
    texts = [(i, " ".join(["w"] * rng.randint(0, 60)) or None) for i in range(600)] + [(7, "again and again")] * 3
    sources = ["hot" if i < 300 else rng.choice(["a", "b", "é", None]) for i in range(len(texts))]
    rows = mixing.copies(documents(spark, texts, sources)).collect()
    sizes = defaultdict(int)
    for (_, t), s in zip(texts, sources):
        sizes[s] += len(split(t))
    want, taken = filled(dict(sizes)), defaultdict(int)
    for r in rows:
        assert r.source_size == sizes[r.source] and abs(r.target - want[r.source]) < 1e-6 * max(1, want[r.source]) and 0 <= r.copies <= 2
        taken[r.source] += r.copies * r["size"]
    for s, t in want.items():
        assert abs(taken[s] - t) <= max(120, 0.02 * t)
    again = mixing.copies(documents(spark, texts, sources).repartition(7)).collect()
    assert Counter(map(tuple, rows)) == Counter(map(tuple, again))
    assert mixing.copies(odd).count() == odd.count() and mixing.copies(nothing).count() == 0
    docs = documents(spark, texts[:600], sources[:600])
    n = {r.doc_id: r.copies for r in mixing.copies(docs).collect()}
    made = Counter(r.doc_id for r in mixing.mixed(docs).collect())
    assert made == Counter({k: v for k, v in n.items() if v}) and mixing.mixed(docs).columns == docs.columns


# urls
def judged(url):
    host = path = ""
    if url and "://" in url:
        rest = url.split("://", 1)[1]
        clean = re.split("[?#]", rest)[0]
        host, slash, tail = clean.partition("/")
        host, path = "".join(c.lower() if c.isascii() else c for c in host), slash + tail
    fits = [(h + p, v) for h, p, v in url_filter.RULES if (host == h or host.endswith("." + h)) and path.startswith(p)]
    return host, path, max(fits, key=lambda x: len(x[0]), default=(None, None))


def test_urls(spark):
    pages = spark.read.parquet(f"{MEDIUM}/pages.parquet").select("page_id", "url")
    odd = [(901, None), (902, ""), (903, "no scheme"), (904, "http://"), (905, "http://COM"), (906, "http://a.example.com?x=/en/"), (907, "http://WWW.Example.com/en/x?y://z"), (908, "ftp://u.net/fr/#/es/"), (909, "http://xcom/en/"), (None, "http://a.net/es/"), (905, "http://COM"), (910, "http://É.net/fr/")]
    both = pages.unionByName(spark.createDataFrame(odd, "page_id long, url string")).withColumn("label", F.lit("x")).withColumn("host", F.lit(3))
    urls = defaultdict(list)
    for r in both.collect():
        urls[r.page_id].append(r.url)
    rows = url_filter.judge(both).collect()
    assert len(rows) == both.count()
    for r in rows:
        host, path, (rule, verdict) = judged(urls[r.page_id][0])
        assert (r.host, r.path, r.rule) == (host, path, rule), r
        assert r.verdict == verdict if verdict else r.verdict in ("allow", "block")
    few = spark.createDataFrame([(1, "http://a.com/x"), (2, "http://b.org/")], "page_id long, url string")
    assert {r.verdict for r in url_filter.judge(few).collect()} == {"allow"}
    assert url_filter.judge(few.limit(0)).count() == 0


def test_url_trees_on_held_out_urls(spark):
    """Labelled URLs that neither the trees nor their statistics have seen; and URLs without a rule get both verdicts."""
    pages = spark.read.parquet("/root/testdata/sf0.1/pages.parquet").select("page_id", "url")
    rows = url_filter.held_out(pages).collect()
    blocked = np.mean([r.label for r in rows])
    assert len(rows) > 200 and 0.1 < blocked < 0.9
    assert np.mean([(r.p_block >= 0.5) == (r.label == 1) for r in rows]) > max(0.9, blocked, 1 - blocked)
    free = Counter(r.verdict for r in url_filter.judge(pages).filter("rule IS NULL").collect())
    assert min(free["allow"], free["block"]) > 20


def test_very_long_urls(spark):
    urls = ["http://a.com/" + "x" * 2_000_000, "https://b.net/es/" + "1?" * 500_000, "http://" + "h" * 1_000_000 + ".org/"]
    rows = url_filter.judge(spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")).collect()
    assert sorted((r.page_id, r.rule, len(r.path)) for r in rows)[:2] == [(0, "com/", 2_000_001), (1, "net/es/", 5)]


# warc
def test_warc(spark):
    long = "<p>é" * 40_000
    rows = [(5, "http://a/\r\nx: y", "same"), (3, None, "same"), (9, "u", "same"), (4, "u", None), (6, "u", ""), (7, "u", long), (8, "u", long), (10, "u", "x\r\n\r\nWARC/1.1\r\n\r\n"), (None, "u", "same"), (None, "u", "alone"), (11, "u", "y" * 5000)]
    pages = spark.createDataFrame([(*r, "x", 1) for r in rows], "page_id long, url string, html string, digest string, first_id long")
    for least, compression in ((0, "none"), (10, "gzip")):
        path = common.shared_dir(spark, "warc-test")
        warc.write_archives(pages, path, least, segment=700, compression=compression)
        got = warc.read_archives(spark, path).collect()
        assert len(got) == len(rows) and all(r.whole for r in got)
        known = defaultdict(list)
        for i, _, h in rows:
            known[(h or "").encode()].append(i)
        for r in got:
            payload = next(p for p in known if r.page_id in known[p] and warc.sha1_base32(p) == r.payload_digest)
            first = min((x for x in known[payload] if x is not None), default=None)
            revisit = len(payload) >= least and len(known[payload]) > 1 and r.page_id != first
            assert (r.payload_bytes, r.record_type, r.refers_to) == (len(payload), "revisit" if revisit else "response", first if revisit else None)
    assert warc.archived(pages.limit(0)).count() == 0
    assert base64.b32encode(hashlib.sha1(b"x").digest()).decode() == warc.sha1_base32(b"x")


def test_warc_notices_missing_segments(spark):
    blocks = warc.records_of(1, "u", b"z" * 5000, None, 1000)
    assert warc.unchunked(warc.chunked(b"q" * 20_000)) == b"q" * 20_000
    parts = [warc.part_of(*next(warc.parsed(b + b"\r\n\r\n"))) for b in blocks]
    schema = "parts array<struct<segment:int,total:bigint,page_id:bigint,record_type:string,refers_to:bigint,block:binary>>"
    row = lambda ps: ([(p[1], p[2], p[3], p[4], p[5], p[8]) for p in ps],)
    out = spark.createDataFrame([row(parts), row(parts[:2] + parts[3:])], schema).mapInArrow(warc.joining, "page_id bigint, record_type string, refers_to bigint, payload_bytes bigint, payload_digest string, whole boolean").collect()
    assert sorted((r.whole, r.payload_bytes) for r in out) == [(False, None), (True, 5000)]


# tokens
def test_token_records(spark, odd, nothing):
    from tokenizers import Tokenizer

    whole = Tokenizer.from_file(queries.tokenizer_file())
    whole.encode_special_tokens = True
    path = common.shared_dir(spark, "token-test")
    token_records.write_records(odd, f"{path}/records", queries.tokenizer_file(), partitions=3)
    index = {(r.file, r["at"]): r for r in token_records.write_index(spark, f"{path}/records", f"{path}/index").collect()}
    rows = token_records.scan_records(spark, f"{path}/records", with_ids=True).collect()
    want = Counter((i, tuple([*(whole.encode(t or "", add_special_tokens=False).ids), 2])) for i, t in odd_texts())
    assert Counter((r.doc_id, tuple(r.ids)) for r in rows) == want
    start = 0
    for r in sorted(rows, key=lambda r: (r.part, r["at"])):
        at = index[(r.file, r["at"])]
        assert at.start == start and at.ids_crc32 == zlib.crc32(np.array(r.ids, "<u4").tobytes()) and at.n_tokens == len(r.ids)
        with open(r.file.removeprefix("file:"), "rb") as f:
            f.seek(at["at"])
            assert next(token_records.frames(f.read(at.length) + b"\n"))[2] == r.doc_id
        start += len(r.ids)
    ids = [r.doc_id for r in sorted(rows, key=lambda r: (r.part, r["at"]))]
    assert ids[0] is None and ids[1:] == sorted(ids[1:])
    assert token_records.token_records(nothing, queries.tokenizer_file()).count() == 0
    with pytest.raises(ValueError):
        list(token_records.frames(token_records.frame(1, b"\x01\x00", 2)[:-1] + b"\x00\n"))


def test_pieces_are_encoded_as_whole_texts():
    with open(queries.tokenizer_file(), encoding="utf-8") as f:
        own = token_records.PieceEncoder(f.read())
    rng = random.Random(3)
    bits = [" ", "  ", "\n", "\t", " ", " ", "\x1c", "\x85", "a", "Zé", "12", "...", "'s", "漢", "\x00", "<|endoftext|>", ".", ",", "_", "²", "Ⅷ", "A.b"]
    texts = ["".join(rng.choice(bits) for _ in range(rng.randint(0, 12))) for _ in range(5000)]
    want = [e.ids for e in own.tokenizer.encode_batch(texts, add_special_tokens=False)]
    assert [np.frombuffer(x, own.kind).tolist() for x in own.encode(texts)] == want


def test_added_tokens_in_texts_are_encoded_as_the_library_does(spark, tmp_path):
    from tokenizers import AddedToken, Tokenizer

    texts = ["a b<|endoftext|>c", "plain words", "<|endoftext|>", "x <|endoftext|> y. z", "<|endof text|>", "say hello world twice", "one stop.", "a\nb c"]
    more = Tokenizer.from_file(queries.tokenizer_file())
    more.add_tokens(["hello world", "stop.", AddedToken("\nb", lstrip=True)])
    more.save(f"{tmp_path}/more.json")
    for file in (queries.tokenizer_file(), f"{tmp_path}/more.json"):
        whole = Tokenizer.from_file(file)
        want, start = [], 0
        for i, t in enumerate(texts):
            ids = [*whole.encode(t, add_special_tokens=False).ids, 2]
            want.append((i, start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
            start += len(ids)
        rows = token_records.token_records(documents(spark, list(enumerate(texts))), file).collect()
        assert sorted((r.doc_id, r.start, r.n_tokens, r.ids_crc32) for r in rows) == want


# near duplicates
def linked(texts):
    sets = []
    for _, t in texts:
        w = split(t, True)
        sets.append({tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set())
    parent = list(range(len(texts)))

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in range(len(texts)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if both and 100 * both >= 75 * (len(sets[i]) + len(sets[j]) - both):
                parent[root(i)] = root(j)
    low = {}
    for i, (d, _) in enumerate(texts):
        if d is not None:
            low[root(i)] = min(low.get(root(i), d), d)
    return Counter((d, len(sets[i]), low.get(root(i))) for i, (d, _) in enumerate(texts))


def test_near_duplicates(spark, odd, nothing):
    rng = random.Random(4)
    texts = odd_texts()
    # a large group around one text, with edits that leave many pairs just above and below the limit
    centre = [f"c{i}" for i in range(60)]
    for k in range(400):
        words = list(centre)
        for _ in range(rng.randint(1, 3)):
            words[rng.randrange(60)] = f"x{rng.randrange(1000)}"
        texts.append((100 + k, " ".join(words)))
    rows = near_duplicates.near_duplicates(documents(spark, texts)).collect()
    assert Counter((r.doc_id, r.n_shingles, r.component_id) for r in rows) == linked(texts)
    assert all(r.kept == (r.doc_id is not None and r.doc_id == r.component_id) for r in rows)
    assert near_duplicates.near_duplicates(nothing).count() == 0
    kept = near_duplicates.deduplicated(odd)
    assert kept.columns == odd.columns and {r.doc_id for r in kept.collect()} >= {1, 2, 7, 12, None} and 9 not in {r.doc_id for r in kept.collect()}


def test_pairs_at_the_limit_with_few_equal_coordinates(spark):
    """Three of four shingles are common, but only 28 to 31 coordinates of the signatures."""
    texts = []
    for k, (i, side) in enumerate([(55437, "last"), (96769, "last"), (372215, "last"), (353002, "first"), (462650, "first"), (515060, "first")]):
        words = [f"w{8 * i + j}" for j in range(8)]
        texts += [(2 * k, " ".join(words)), (2 * k + 1, " ".join(words[:-1] if side == "last" else words[1:]))]
    signs = near_duplicates.signatures(near_duplicates.hashed([t.encode() for _, t in texts], near_duplicates.WIDTH))
    assert all(28 <= n <= 31 for n in (signs[::2] == signs[1::2]).sum(1))
    rows = near_duplicates.near_duplicates(documents(spark, texts)).collect()
    assert {r.doc_id: r.component_id for r in rows} == {i: i - i % 2 for i, _ in texts}


# passages
def removed(texts, window):
    words = [split(t) for _, t in texts]
    seen = Counter(tuple(w[i : i + window]) for w in words for i in range(len(w) - window + 1))
    out = Counter()
    for (d, _), w in zip(texts, words):
        gone = {k for i in range(len(w) - window + 1) if seen[tuple(w[i : i + window])] > 1 for k in range(i, i + window)}
        out[(d, len(w), len(gone), b" ".join(x for k, x in enumerate(w) if k not in gone).decode())] += 1
    return out


@pytest.mark.parametrize("window,shard_rows", [(35, 256), (35, 2), (3, 4)])
def test_passages(spark, odd, nothing, window, shard_rows):
    rows = passages.without_passages(odd, window=window, shard_rows=shard_rows).collect()
    assert Counter(map(tuple, rows)) == removed(odd_texts(), window)
    assert passages.without_passages(nothing).count() == 0


def test_a_text_that_repeats_itself(spark):
    texts = [(1, "a b c " * 30), (2, "z a b c a y"), (3, "a " * 50)]
    assert Counter(map(tuple, passages.without_passages(documents(spark, texts), window=4).collect())) == removed(texts, 4)


@pytest.mark.parametrize("longest,shard_bytes,automaton_bytes", [(1 << 10, 1 << 22, 1 << 20), (7, 1 << 22, 1 << 20), (1 << 10, 300, 50), (3, 1, 1)])
def test_passages_in_parts_and_several_automata(spark, monkeypatch, longest, shard_bytes, automaton_bytes):
    for name, value in (("LONGEST", longest), ("MOST_SHARD_BYTES", shard_bytes), ("AUTOMATON_BYTES", automaton_bytes)):
        monkeypatch.setattr(passages, name, value)
    rng = random.Random(8)
    ids = [f"id{i}" for i in range(390)]
    texts = [(1, " ".join(ids)), (2, " ".join(ids[100:300])), (3, " ".join(rng.choice(ids[:9]) for _ in range(390))), (4, " ".join(ids[::-1])), (5, "id1 id2 id3 id4 id5 id7"), (5, "id1 id2 id3 id4 id5 id7"), (None, "x " + " ".join(ids[50:70]))]
    for shard_rows in (1, 3, 256):
        assert Counter(map(tuple, passages.without_passages(documents(spark, texts), window=4, shard_rows=shard_rows).collect())) == removed(texts, 4)


def test_only_what_an_automaton_finds_is_removed():
    """Without phrases nothing is found, nor with a phrase whose words aren't there, nor once with one from the shard itself."""
    texts = [b"a b c d e", b"x b c d y"]
    marked = lambda phrases: [m.astype(int).tolist() for m in passages.located(phrases, texts, 3)]
    nothing = [[0] * 5, [0] * 5]
    assert marked([]) == nothing and marked([(b"b c e", True)]) == nothing and marked([(b"a b c", False)]) == nothing
    assert marked([(b"b c d", False)]) == [[0, 1, 1, 1, 0]] * 2
    assert marked([(b"a b c d q", True)]) == [[1, 1, 1, 1, 0], [0, 1, 1, 1, 0]]


def test_passages_with_ids_of_any_type(spark):
    rows = [("p-1", "a b c d"), ("p-2", "z a b c"), (None, None)]
    got = passages.without_passages(spark.createDataFrame(rows, "doc_id string, text string"), window=3).collect()
    assert sorted(map(tuple, got), key=str) == sorted([("p-1", 4, 3, "d"), ("p-2", 4, 3, "z"), (None, 0, 0, "")], key=str)


# decontamination
def hits(texts, items, width=10):
    words = lambda t: [x for x in re.split(r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+", "".join(c.lower() if c.isascii() else c for c in t or "")) if x]
    windows = defaultdict(set)
    for i, t in items:
        w = words(t)
        for k in range(max(1, len(w) - width + 1)) if w else ():
            windows[tuple(w[k : k + width])].add(i)
    out = Counter()
    for d, t in texts:
        w, at, ids = words(t), set(), set()
        for n in {len(x) for x in windows}:
            for k in range(len(w) - n + 1):
                if tuple(w[k : k + n]) in windows:
                    at.update(range(k, k + n))
                    ids |= {str(i) for i in windows[tuple(w[k : k + n])] if i is not None}
        out[(d, len(w), len(at), tuple(sorted(ids)))] += 1
    return out


@pytest.mark.parametrize("small", [1000, 0])
def test_decontamination(spark, odd, nothing, small):
    long = odd_texts()[6][1]
    texts = odd_texts() + [(20, "É x-Y: ünï b"), (21, "to be or to be or to be"), (22, "to be")]
    items = [(1, " ".join(long.split()[40:75])), (2, "x y"), (3, "To be, or"), (4, None), (5, ""), (None, "one two"), (6, " ".join(long.split()[40:75])), (10, "not there at all, never"), (7, "to be or to be or to be or to be or")]
    benchmark = spark.createDataFrame([(i, t, "w") for i, t in items], "item_id long, text string, words string")
    rows = decontaminate.contaminated(documents(spark, texts), benchmark, small=small).collect()
    assert Counter((r.doc_id, r.n_words, r.n_hit, tuple(r.item_ids)) for r in rows) == hits(texts, items)
    assert decontaminate.contaminated(nothing, benchmark).count() == 0
    assert decontaminate.contaminated(odd, benchmark.limit(0)).filter("n_hit > 0").count() == 0
    kept = decontaminate.clean(odd, benchmark)
    assert kept.columns == odd.columns and 7 not in {r.doc_id for r in kept.collect()} and 4 in {r.doc_id for r in kept.collect()}


# fingerprints
def paragraphs(t):
    return {x for x in re.split(r"\n+|(?<=[.!?])\s+(?=[B-D])", t or "") if x}


def with_followers(texts):
    """(id, text, edited text, next text) in descending order of ids."""
    ordered = sorted(texts, key=lambda x: -x[0])
    for k, (i, t) in enumerate(ordered):
        t, following = t or "", ordered[(k + 1) % len(ordered)][1] or ""
        yield i, t, t[: len(t) - len(t) // 3] + following[: len(t) // 3], following


def paragraph_texts():
    many = lambda a, b: "\n".join(f"line {k}" for k in range(a, b))
    return [(i, t) for i, t in odd_texts() if i is not None and i != 12] + [(40, "a. B. C\nd"), (41, "a. B. C\nd"), (50, "A x. " * 40), (51, many(0, 60)), (60, many(20, 90)), (61, many(0, 3)), (62, many(0, 900)), (10**12, "far! Away?"), (-(2**63), "lowest")]


@pytest.mark.parametrize("cells_per_key,bucket_rows", [(fingerprints.CELLS_PER_KEY, 128), (0.05, 3)])
def test_fingerprints(spark, nothing, monkeypatch, cells_per_key, bucket_rows):
    """Small tables at first and few rows to a bucket give the same, as tables grow and rows are carried over borders."""
    monkeypatch.setattr(fingerprints, "BUCKET_ROWS", bucket_rows)
    texts = paragraph_texts()

    def like(a, b):
        a, b = paragraphs(a), paragraphs(b)
        return 1 - len(a ^ b) / (len(a) + len(b)) if a or b else 1.0

    rows = fingerprints.fingerprints(documents(spark, texts), cells_per_key=cells_per_key).collect()
    by = {r.doc_id: r for r in rows}
    assert len(rows) == len(texts) == len(by)
    for i, t, new, following in with_followers(texts):
        r = by[i]
        assert r.n_chars == len(t) and r.edited_sha256 == hashlib.sha256(new.encode()).hexdigest()
        assert abs(r.near_edited - like(t, new)) < 1e-9 and abs(r.near_next - like(t, following)) < 1e-9
    assert by[40].fingerprint == by[41].fingerprint != by[50].fingerprint and by[1].fingerprint == by[2].fingerprint
    assert max(r.tries for r in rows) > 1
    assert fingerprints.fingerprints(nothing).count() == 0
    alone = fingerprints.fingerprints(documents(spark, [(3, "only one")])).first()
    assert alone.near_next == 1.0


def test_likeness_follows_from_two_fingerprints(spark):
    """A program of its own subtracts and peels the printed tables, and gets the same; from each it gets as many keys as the text has paragraphs."""
    texts = paragraph_texts()
    by = {r.doc_id: r for r in fingerprints.fingerprints(documents(spark, texts)).collect()}

    def place(key, part, cells):
        h = xxhash.xxh64_intdigest(part.to_bytes(4, "little"), xxhash.xxh64_intdigest((key & (2**64 - 1)).to_bytes(8, "little"), 42))
        return (h - 2**64 if h >= 2**63 else h) % cells + part * cells

    def read(text):
        size, *cells = text.split(";")
        return int(size), [[int(x, 16) for x in c.split(".")] for c in cells if c]

    def peel(size, cells):
        """{key: sign} that a table holds, or None where peeling ends early. Checks are learned from single cells and must hold."""
        table = defaultdict(lambda: [0, 0, 0])
        for at, n, k, c in cells:
            for x, f in enumerate((n, k, c)):
                table[at][x] = table[at][x] + f if x == 0 else table[at][x] ^ f
        out, todo = {}, True
        while todo:
            todo = False
            for at, (n, k, c) in list(table.items()):
                if abs(n) == 1 and place(k, at // size, size) == at and k not in out:
                    cells_of = [place(k, p, size) for p in range(3)]
                    for x in cells_of:
                        table[x] = [table[x][0] - n, table[x][1] ^ k, table[x][2] ^ c]
                    out[k] = n
                    todo = True
        return out if all(v == [0, 0, 0] for v in table.values()) else None

    def near(one, other):
        (a, first), (b, second) = read(one), read(other)
        own, theirs = peel(a, first), peel(b, second)
        size = min(a, b)
        fold = lambda cells, s, sign: [(at // s * size + at % s % size, sign * n, k, c) for at, n, k, c in cells]
        found = peel(size, fold(first, a, 1) + fold(second, b, -1))
        if found is not None:
            assert found.keys() == own.keys() ^ theirs.keys()
        return 1 - len(own.keys() ^ theirs.keys()) / (len(own) + len(theirs)) if own or theirs else 1.0, found is not None

    subtracted = 0
    for i, t, new, following in with_followers(texts):
        after = next(j for j, x, *_ in with_followers(texts) if x == following and j in by)
        assert len(peel(*read(by[i].fingerprint))) == len(paragraphs(t))
        for got, (want, done) in ((by[i].near_edited, near(by[i].fingerprint, by[i].edited_fingerprint)), (by[i].near_next, near(by[i].fingerprint, by[after].fingerprint))):
            assert abs(got - want) < 1e-9
            subtracted += done
    assert subtracted > len(texts)


@pytest.mark.parametrize("cells_per_key", [fingerprints.CELLS_PER_KEY, 0.05])
def test_fingerprints_give_the_digests_that_differ(spark, cells_per_key):
    texts = paragraph_texts()
    pairs = {i: (paragraphs(t), paragraphs(new), paragraphs(following)) for i, t, new, following in with_followers(texts)}
    every = sorted(set().union(*(x for p in pairs.values() for x in p)))
    digest = {r.x: r.k for r in spark.createDataFrame([(x,) for x in every], "x string").select("x", F.xxhash64("x").alias("k")).collect()}
    of = lambda x: sorted(digest[p] for p in x)
    for r in fingerprints.fingerprints(documents(spark, texts), cells_per_key=cells_per_key, digests=True).collect():
        a, e, b = pairs[r.doc_id]
        assert (r.only_text_edited, r.only_edited, r.only_text_next, r.only_next) == (of(a - e), of(e - a), of(a - b), of(b - a))


def test_fingerprints_with_ties(spark):
    texts = [(1, "a"), (1, "b"), (1, "b"), (None, "c"), (None, None), (2, "d")]
    assert Counter(r.doc_id for r in fingerprints.fingerprints(documents(spark, texts)).collect()) == Counter(i for i, _ in texts)


# toxicity
def test_toxicity(spark, odd, nothing):
    docs, labels = spark.read.parquet(f"{MEDIUM}/documents.parquet"), spark.read.parquet(f"{MEDIUM}/labels.parquet")
    model = toxicity.train(docs, labels)
    rows = toxicity.score(docs, model).join(labels, "doc_id").filter(toxicity.held_out(F.col("doc_id"))).collect()
    toxic, plain = [r.score for r in rows if r.toxic], [r.score for r in rows if not r.toxic]
    assert np.mean([(a > b) + 0.5 * (a == b) for a in toxic for b in plain]) > 0.75  # 51 toxic rows in all
    assert np.mean([s >= toxicity.THRESHOLD for s in plain]) < 0.1
    scores = [r.score for r in toxicity.score(odd, model).collect()]
    assert len(scores) == odd.count() and all(0 <= s <= 1 for s in scores)
    assert toxicity.score(nothing, model).count() == 0 and toxicity.accepted(odd, model, 2.0).columns == odd.columns
    assert toxicity.accepted(odd, model, 2.0).count() == odd.count() and toxicity.accepted(odd, model, 0.0).count() == 0
    empty = toxicity.train(docs, labels.limit(0))
    assert {r.score for r in toxicity.score(odd, empty).collect()} == {0.0}


def test_toxicity_never_learns_from_held_out_rows(spark):
    docs, labels = spark.read.parquet(f"{MEDIUM}/documents.parquet"), spark.read.parquet(f"{MEDIUM}/labels.parquet")
    flipped = labels.withColumn("toxic", F.when(toxicity.held_out(F.col("doc_id")), 1 - F.col("toxic")).otherwise(F.col("toxic")))
    assert toxicity.train(docs, labels) == toxicity.train(docs, flipped)


def test_toxicity_scores_follow_from_single_windows(spark, odd):
    """Windows cut and compressed one by one, and the features and the score computed from their lengths."""
    import zstandard

    rng = random.Random(3)
    word = lambda: "".join(rng.choice("aeioulmnrst") for _ in range(rng.randint(2, 8)))
    vocabulary, bad = [word() for _ in range(300)], [word() + "x" for _ in range(12)]
    text = lambda y: " ".join(rng.choice(bad) if y and rng.random() < 0.1 else rng.choice(vocabulary) for _ in range(rng.randint(3, 60))).encode()
    rows = [(i, text(i % 3 == 0), int(i % 3 == 0)) for i in range(900)]
    model = toxicity.fitted(rows)
    how = zstandard.ZstdCompressionParameters(window_log=17, hash_log=16, chain_log=16, search_log=4, min_match=4, strategy=zstandard.STRATEGY_GREEDY, write_content_size=0, write_checksum=0, write_dict_id=0)
    sides = [zstandard.ZstdCompressor(dict_data=zstandard.ZstdCompressionDict(d, dict_type=zstandard.DICT_TYPE_RAWCONTENT), compression_params=how) for d in (model.toxic, model.ordinary)]
    tests = [text(y) for y in (0, 1) * 20] + [b"", b"  ", b"one", b"One two THREE four five", b"a b c d e f"]
    scores = toxicity.scores(model, tests)
    for t, score in zip(tests, scores):
        words = t.lower().split()
        cuts = [t.lower()[m[0].start() : m[-1].end()] + b" " for m in ([*re.finditer(rb"[^ ]+", t)][i : i + 5] for i in range(0, max(1, len(words) - 1), 4)) if m]
        gap = sorted((len(sides[1].compress(c)) - len(sides[0].compress(c)) for c in cuts), reverse=True)
        x = np.zeros(toxicity.FEATURES)
        if gap:
            x[:6] = [gap[0], gap[min(1, len(gap) - 1)], gap[min(2, len(gap) - 1)], np.mean(gap), np.std(gap), np.log1p(len(gap))]
            for k, least in enumerate(toxicity.STEPS):
                x[6 + 2 * k], x[7 + 2 * k] = np.mean([g >= least for g in gap]), np.log1p(sum(g >= least for g in gap))
        want = 1 / (1 + np.exp(-(model.weights[0] + ((x - model.centre) / model.scale) @ np.array(model.weights[1:]))))
        assert abs(score - want) < 1e-9, t
    assert scores[1:40:2].mean() > scores[:40:2].mean() + 0.3


def test_toxicity_learns_from_a_bounded_sample(spark):
    """A share of billions is still a share; texts beyond the bytes are left out."""
    ids = spark.range(20_000).select(F.col("id").cast("string").alias("x"))
    assert 0.45 < ids.filter(toxicity.drawn(F.col("x"), 0.5)).count() / 20_000 < 0.55
    assert ids.filter(toxicity.drawn(F.col("x"), 1.0)).count() == ids.filter(url_filter.drawn(F.col("x"), 7.0)).count() == 20_000
    assert toxicity.drawn(F.col("x"), 1e-12) is not None and int(1e-12 * 2**63) > 0
    docs, labels = spark.read.parquet(f"{MEDIUM}/documents.parquet"), spark.read.parquet(f"{MEDIUM}/labels.parquet")
    few = toxicity.train(docs, labels, train_bytes=100_000)
    assert few != toxicity.train(docs, labels) and toxicity.train(docs, labels, train_bytes=0).weights == ()


def test_toxicity_is_fitted_in_a_task(spark, monkeypatch):
    """The driver gets the model, not the texts; it is the model of those texts."""
    docs, labels = spark.read.parquet(f"{MEDIUM}/documents.parquet"), spark.read.parquet(f"{MEDIUM}/labels.parquet")
    known = labels.filter(F.col("toxic").isin(0, 1) & ~toxicity.held_out(F.col("doc_id"))).select("doc_id", "toxic")
    rows = [(r.doc_id, (r.text or "").encode(), r.toxic) for r in docs.join(known, "doc_id").select("doc_id", "text", "toxic").collect()]
    seen, got = Counter(r.toxic for r in known.collect()), {y: len({i for i, _, x in rows if x == y}) for y in (0, 1)}
    assert 0 < seen[1] <= toxicity.TOXIC_ROWS and 0 < seen[0] <= toxicity.ORDINARY_ROWS  # so all are drawn
    want = toxicity.fitted(rows, (got[0] / seen[0]) / (got[1] / seen[1]))
    real = toxicity.fitted
    monkeypatch.setattr(toxicity, "fitted", lambda rows, odds=1.0: replace(real(rows, odds), base=float(os.getpid())))
    model = toxicity.train(docs, labels)
    assert model.base != os.getpid() and replace(model, base=want.base) == want


# queries
@pytest.mark.parametrize("name", ["op3_secret_automaton", "op4_systematic_mix", "op7_warc_segments", "op9_passage_automata", "op10_prefix_decontamination", "op2_minhash_inverted_join"])
def test_same_as_sql(spark, name):
    df = queries.queries()[name](spark, SMALL)
    got = views(SMALL).execute(queries.oracle_sql()[name])
    columns = [d[0] for d in got.description]
    assert bag(df.columns, [tuple(r) for r in df.collect()]) == bag(columns, got.fetchall())


def test_components(spark):
    from tallykeep.llm.graph import components

    rng = random.Random(6)
    edges = [(rng.randrange(400), rng.randrange(400)) for _ in range(260)] + [(i, i + 1) for i in range(1000, 1040)] + [(2000, i) for i in range(2001, 2300)] + [(3000, 3000)]
    parent = {x: x for e in edges for x in e}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for u, v in edges:
        a, b = sorted((root(u), root(v)))
        parent[b] = a
    got = {r.node: r.label for r in components(spark.createDataFrame(edges, "u long, v long")).collect()}
    assert got == {x: root(x) for x in parent}

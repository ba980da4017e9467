"""Removal of repeated passages by sharded Aho-Corasick automata.

1. Documents are dealt to shards by a hash. A shard sends the 64-bit hash of each window of WINDOW words, once or twice
   (twice: the window is there more than once), to the bucket of the hash. A bucket finds the hashes that recur. For
   each shard that has one it names a provider: the shard before it among those that have the hash, for the first one
   the second, and the shard itself if no other has it. So a window that a third of all shards have costs each of them
   one message, and no shard serves more than two others with it.
2. A shard writes the documents that no recurring window touches as they are. It offers runs of the windows that it was
   named provider of, as texts of words, to the shards that asked for them, and passes the other documents on.
3. Each shard compiles the passages that were offered to it into Aho-Corasick automata (pyahocorasick) and streams its
   documents through all of them. Only what an automaton finds, word for word, is removed; a passage that comes from the
   shard itself must be found twice. Offered runs are cut where their windows don't always follow each other in the
   shard's own texts, so every occurrence of a window lies in one of a phrase.

Hashes only say where to look: two different windows with one hash remove nothing, though one may come between two that
recur, with a probability of 2**-64 for each pair of windows. A shard's memory is bounded by parts of MOST_SHARD_BYTES of
text and automata of AUTOMATON_BYTES of phrases.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type

from tallykeep.llm import common

common.ship(__name__)

WINDOW = 35
#: Documents in a shard, about; bytes of hashes in a bucket, about; bytes of hashes or texts in a partition, about, and partitions at most, of more bytes then; bytes that are written to a file, about.
SHARD_ROWS, BUCKET_BYTES, PARTITION_BYTES, MOST_PARTITIONS, FILE_BYTES = 256, 6 << 20, 12 << 20, 20_000, 48 << 20
#: Windows that a task hashes before it sends messages.
AT_ONCE = 1 << 18
#: Shards are numbered by 32 bits.
MOST_SHARDS = (1 << 31) - 1
#: A shard with more text is worked on in parts; an automaton has phrases of so many bytes, about.
MOST_SHARD_BYTES, AUTOMATON_BYTES = 4 << 20, 1 << 20
#: Windows of a phrase at most; the next phrase of a longer run starts with the next window, so none is lost.
LONGEST = 1 << 10
OWN = -1


def window_hashes(texts: list[bytes | None], window: int):
    """(hash of the window at each word; whether it stays in its text; first word of each text; starts; ends; data)."""
    words, firsts, starts, ends, data = common.words_of(texts, False)
    out = np.zeros(len(words), np.uint64)
    first = common.grams(words, window)
    out[: len(first)] = first
    left = np.repeat(firsts[1:], np.diff(firsts)) - np.arange(len(words))
    return out, left >= window, firsts, starts, ends, data


def differ(x: np.ndarray) -> np.ndarray:
    """Whether each but the first differs from the one before it."""
    return x[1:] != x[:-1]


def at_most_twice(shards: np.ndarray, hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sorted by shard, a shard's hashes once or twice each."""
    order = np.lexsort((hashes, shards))
    shards, hashes = shards[order], hashes[order]
    keep = np.ones(len(hashes), bool)
    keep[2:] = (hashes[2:] != hashes[:-2]) | (shards[2:] != shards[:-2])
    return shards[keep], hashes[keep]


def places(known: np.ndarray, hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(first, last) of the places in known, which is sorted, that hold each hash."""
    return np.searchsorted(known, hashes, "left"), np.searchsorted(known, hashes, "right")


def sending(window: int, buckets: int):
    """(bucket, shards, hashes) from rows (shard, text): a message holds what a bucket gets of AT_ONCE windows."""

    def messages(found: list[tuple[np.ndarray, np.ndarray]]) -> pa.RecordBatch:
        shards, hashes = at_most_twice(*(np.concatenate(x) for x in zip(*found)))
        # the highest bits deal hashes to buckets; within a bucket they stay in the order of shards, which compresses
        bucket = (((hashes >> np.uint64(32)) * np.uint64(buckets)) >> np.uint64(32)).astype(np.int64)
        order = np.argsort(bucket, kind="stable")
        bucket, shards, hashes = bucket[order], shards[order].astype(np.int32), hashes[order]
        cuts = np.flatnonzero(differ(bucket)) + 1
        parts = lambda x: pa.array([p.tobytes() for p in np.split(x, cuts)], pa.binary())
        return pa.RecordBatch.from_arrays([pa.array(bucket[np.concatenate([[0], cuts])]), parts(shards), parts(hashes)], ["bucket", "shards", "hashes"])

    def run(batches):
        common.task_of("passages")
        found, size = [], 0
        for batch in batches:
            shards = batch.column(0).to_numpy()
            for first, texts in common.pieces(batch.column(1)):
                hashes, valid, firsts, *_ = window_hashes(texts, window)
                found.append((np.repeat(shards[first : first + len(texts)], np.diff(firsts))[valid], hashes[valid]))
                size += len(found[-1][1])
                if size > AT_ONCE:
                    yield messages(found)
                    found, size = [], 0
        if size:
            yield messages(found)

    return run


def providers(shards: np.ndarray, hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(hash, shard that has it, its provider) of all hashes that are there twice; each shard once for a hash."""
    order = np.lexsort((shards, hashes))
    hashes, shards = hashes[order], shards[order]
    same = ~differ(hashes)
    twice = np.zeros(len(hashes), bool)
    twice[1:] |= same
    twice[:-1] |= same
    hashes, shards = hashes[twice], shards[twice]
    if not len(hashes):
        return hashes, shards, shards
    once = np.concatenate([[True], differ(hashes) | (shards[1:] != shards[:-1])])
    hashes, shards = hashes[once], shards[once]
    first = np.concatenate([[True], differ(hashes)])
    alone = first & np.concatenate([first[1:], [True]])
    before, behind = np.roll(shards, 1), np.roll(shards, -1)
    return hashes, shards, np.where(alone, shards, np.where(first, behind, before))


def confirming(batches):
    """(shard, hashes, dests) from rows (bucket, shards, hashes) sorted by bucket: recurring hashes of a shard, and whom it is to provide with each (OWN: nobody)."""

    def confirm(rows: list[tuple[bytes, bytes]]) -> pa.RecordBatch | None:
        hashes, shards, given = providers(np.concatenate([np.frombuffer(s, np.int32) for s, _ in rows]), np.concatenate([np.frombuffer(h, np.uint64) for _, h in rows]))
        if not len(hashes):
            return None
        # a shard learns of a hash from whom it provides with it; the last one that has it provides nobody
        last = np.concatenate([differ(hashes), [True]])
        two = np.concatenate([[False], ~differ(hashes)]) & np.concatenate([[True], np.concatenate([[True], differ(hashes)])[:-1]])
        idle = last & (given != shards) & ~two
        to, dest, hashes = np.concatenate([given, shards[idle]]), np.concatenate([shards, np.full(idle.sum(), OWN)]).astype(np.int32), np.concatenate([hashes, hashes[idle]])
        order = np.argsort(to, kind="stable")
        to, dest, hashes = to[order], dest[order], hashes[order]
        cuts = np.flatnonzero(np.diff(to)) + 1
        whom = to[np.concatenate([[0], cuts])]
        return pa.RecordBatch.from_arrays([pa.array(whom.astype(np.int64)), pa.array([h.tobytes() for h in np.split(hashes, cuts)], pa.binary()), pa.array([d.tobytes() for d in np.split(dest, cuts)], pa.binary())], ["shard", "hashes", "dests"])

    common.task_of("passages")
    now, held = None, []
    for batch in batches:
        for bucket, shards, hashes in zip(*(c.to_pylist() for c in batch.columns)):
            if bucket != now:
                if held and (found := confirm(held)) is not None:
                    yield found
                now, held = bucket, []
            held.append((shards, hashes))
    if held and (found := confirm(held)) is not None:
        yield found


#: What a shard passes on: finished documents, phrases for a shard, documents to be searched.
FINISHED, PHRASE, DOCUMENT = 0, 1, 2


def offers(texts: list[bytes | None], recurring: np.ndarray, asked: np.ndarray, dests: np.ndarray, window: int) -> tuple[np.ndarray, list[int], dict[tuple[int, bytes], None]]:
    """(whether each text has a recurring window, words of each text, phrases as (dest, words)); recurring and asked are sorted."""
    hashes, valid, firsts, starts, ends, data = window_hashes(texts, window)
    first, last = places(recurring, hashes)
    begins = valid & (last > first)
    sums = np.concatenate([[0], np.cumsum(begins)])
    touched = sums[firsts[1:]] > sums[firsts[:-1]]
    phrases: dict[tuple[int, bytes], None] = {}
    at = np.flatnonzero(begins)
    first, last = places(asked, hashes[at])
    n = last - first
    if n.sum():
        word = np.repeat(at, n)
        dest = dests[np.repeat(first, n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)]
        order = np.lexsort((word, dest))
        word, dest = word[order], dest[order]
        doc = np.searchsorted(firsts, word, "right")
        cuts = np.flatnonzero((dest[1:] != dest[:-1]) | (word[1:] != word[:-1] + 1) | (doc[1:] != doc[:-1])) + 1
        for i, j in zip(np.concatenate([[0], cuts]).tolist(), np.concatenate([cuts, [len(word)]]).tolist()):
            for k in range(int(word[i]), int(word[j - 1]) + 1, LONGEST):
                end = min(k + LONGEST - 1, int(word[j - 1])) + window - 1
                phrases[int(dest[i]), b" ".join(data[starts[k] : ends[end]].split())] = None
    return touched, np.diff(firsts).tolist(), phrases


def offering(window: int, id_type: pa.DataType):
    """(kind, shard, provider, part, n_words, text, doc_id) from rows (shard, doc_id, text, hashes, dests) sorted by shard, messages first."""

    def part_of(shard: int, part: int, messages: list[tuple[bytes, bytes]], ids: list, texts: list[bytes | None]) -> pa.RecordBatch:
        hashes = np.concatenate([np.frombuffer(h, np.uint64) for h, _ in messages]) if messages else np.zeros(0, np.uint64)
        dests = np.concatenate([np.frombuffer(d, np.int32) for _, d in messages]) if messages else np.zeros(0, np.int32)
        recurring = np.unique(hashes)
        asked, dests = hashes[dests != OWN], dests[dests != OWN]
        order = np.argsort(asked, kind="stable")
        rows, every = [], {}
        for a, b in common.chunks(texts):
            touched, n_words, phrases = offers(texts[a:b], recurring, asked[order], dests[order], window)
            every |= phrases
            for i in range(a, b):
                rows.append((DOCUMENT if touched[i - a] else FINISHED, shard, shard, part, n_words[i - a], b" ".join((texts[i] or b"").split()), ids[i]))
        rows += [(PHRASE, dest, shard, part, 0, words, None) for dest, words in every]
        types = (pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.binary(), id_type)
        return pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(zip(*rows), types)], ["kind", "shard", "provider", "part", "n_words", "text", "doc_id"])

    def run(batches):
        common.task_of("passages")
        now, messages, ids, texts, size, part = None, [], [], [], 0, 0
        for batch in batches:
            columns = [batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).cast(pa.binary()).to_pylist(), batch.column(3).to_pylist(), batch.column(4).to_pylist()]
            for shard, doc_id, text, hashes, dests in zip(*columns):
                if shard != now or size > MOST_SHARD_BYTES:
                    if ids:
                        yield part_of(now, part, messages, ids, texts)
                    part += 1
                    if shard != now:
                        now, messages, part = shard, [], 0
                    ids, texts, size = [], [], 0
                if hashes is not None:
                    messages.append((hashes, dests))
                else:
                    ids.append(doc_id)
                    texts.append(text)
                    size += len(text or b"")
        if ids:
            yield part_of(now, part, messages, ids, texts)

    return run


def hashed(texts: list[bytes], window: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(hash of each window that stays in its text, text it is of, whether the window before it is of the same text), texts taken in chunks."""
    found, owner, text_of = [np.zeros(0, np.uint64)], [np.zeros(0, np.int64)], 0
    for a, b in common.chunks(texts):
        hashes, valid, firsts, *_ = window_hashes(texts[a:b], window)
        found.append(hashes[valid])
        owner.append(np.repeat(np.arange(a, b), np.diff(firsts))[valid])
    hashes, owner = np.concatenate(found), np.concatenate(owner)
    return hashes, owner, np.concatenate([[False], owner[1:] == owner[:-1]])[: len(owner)]


def keywords(phrases: list[bytes], texts: list[bytes], window: int) -> list[tuple[int, bytes]]:
    """(phrase, words) of what is searched: runs of a phrase's windows that the texts have, cut where two windows don't always follow each other in the texts."""
    own, _, follows = hashed(texts, window)
    given, owner, joined = hashed(phrases, window)
    if not len(own) or not len(given):
        return []
    # numbers of windows: those of the texts are 0 and on; -1: not in the texts
    names = np.unique(own)
    number = places(names, own)[0]
    first, last = places(names, given)
    given_number = np.where(last > first, first, -1)
    behind = np.where(np.concatenate([follows[1:], [False]]), np.roll(number, -1), -1)
    before = np.where(follows, np.roll(number, 1), -1)
    only = []
    for other in (behind, before):
        low, high = np.full(len(names), len(names)), np.full(len(names), -2)
        np.minimum.at(low, number, other)
        np.maximum.at(high, number, other)
        only.append(np.where(low == high, low, -1))
    here, last_one = given_number[1:], given_number[:-1]
    runs_on = np.zeros(len(given), bool)
    runs_on[1:] = joined[1:] & (here >= 0) & (last_one >= 0) & (only[0][last_one] == here) & (only[1][here] == last_one)
    heads = np.flatnonzero((given_number >= 0) & ~runs_on)
    tails = np.flatnonzero((given_number >= 0) & ~np.concatenate([runs_on[1:], [False]]))
    start_of = np.searchsorted(owner, np.arange(len(phrases)))
    out, split = [], {}
    for i, j in zip(heads.tolist(), tails.tolist()):
        p = int(owner[i])
        if p not in split:
            split = {p: phrases[p].split()}
        at = i - int(start_of[p])
        out.append((p, b" ".join(split[p][at : at + j - i + window])))
    return out


def located(phrases: list[tuple[bytes, bool]], texts: list[bytes], window: int) -> list[np.ndarray]:
    """Which words of each text an automaton of the phrases (words, whether from elsewhere) finds; a phrase that isn't from elsewhere must be found twice."""
    import ahocorasick

    wanted: dict[bytes, bool] = {}
    for p, words in keywords([w for w, _ in phrases], texts, window):
        key = b" " + words + b" "
        wanted[key] = wanted.get(key, False) or phrases[p][1]
    padded = [(b" " + t + b" ").decode("latin-1") for t in texts]  # a character for each byte, so any bytes will do
    # the k-th space stands before the k-th word
    spaces = [np.flatnonzero(np.frombuffer(t.encode("latin-1"), np.uint8) == 32) for t in padded]
    steps = [np.zeros(t.count(b" ") + 2 if t else 1, np.int32) for t in texts]
    todo = list(wanted)
    at = 0
    while at < len(todo):
        automaton, size = ahocorasick.Automaton(), 0
        while at < len(todo) and (size == 0 or size + len(todo[at]) <= AUTOMATON_BYTES):
            automaton.add_word(todo[at].decode("latin-1"), at)
            size += len(todo[at])
            at += 1
        automaton.make_automaton()
        found: dict[int, list[tuple[int, int]]] = {}
        for t, text in enumerate(padded):
            for end, key in automaton.iter(text):
                found.setdefault(key, []).append((t, end))
        for key, hits in found.items():
            if len(hits) > 1 or wanted[todo[key]]:
                n = todo[key].count(b" ") - 1
                for t, end in hits:
                    last = int(np.searchsorted(spaces[t], end))
                    steps[t][last - n] += 1
                    steps[t][last] -= 1
    return [np.cumsum(x)[:-1] > 0 for x in steps]


def searching(window: int, id_type: pa.DataType):
    """(doc_id, n_words, n_removed, kept) from phrases and documents sorted by shard, phrases first, documents by part."""

    def part_of(shard: int, part: int, phrases: list[tuple[int, int, bytes]], rows: list[tuple]) -> pa.RecordBatch:
        given = [(words, (provider, of) != (shard, part)) for provider, of, words in phrases]
        out = []
        for (doc_id, n, text), marks in zip(rows, located(given, [r[2] for r in rows], window)):
            kept = b" ".join([w for w, gone in zip(text.split(b" "), marks.tolist()) if not gone])
            out.append((doc_id, n, int(marks.sum()), kept))
        return pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(zip(*out), (id_type, pa.int64(), pa.int64(), pa.binary()))], ["doc_id", "n_words", "n_removed", "text"])

    def run(batches):
        common.task_of("passages")
        now, phrases, rows, size = (None, None), [], [], 0
        for batch in batches:
            for kind, shard, provider, part, n, text, doc_id in zip(*(c.to_pylist() for c in batch.columns)):
                if (shard, part) != now and rows:
                    yield part_of(*now, phrases, rows)
                    rows = []
                if shard != now[0]:
                    phrases = []
                now = (shard, part)
                if kind == PHRASE:
                    phrases.append((provider, part, text))
                else:
                    rows.append((doc_id, n, text))
        if rows:
            yield part_of(*now, phrases, rows)

    return run


def without_passages(docs: DataFrame, window: int = WINDOW, shard_rows: int = SHARD_ROWS, bucket_bytes: int = BUCKET_BYTES, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_words, n_removed, kept) for each row; kept: the other words, joined by one space.

    Every word is removed that is covered by a window of consecutive words of one text whose words, as they are, also
    start anywhere else, in the same text or another. Null and empty texts have no words. Repeated rows repeat their
    windows, so texts of at least a window's length vanish from both. Ids may be of any type, null or repeated; shards
    follow a hash of id and text, so only rows that are equal in both are sure to share one.
    """
    id_type = docs.schema[id_col].dataType
    arrow_id = to_arrow_type(id_type)
    rows = docs.select(docs[id_col].alias("doc_id"), docs[text_col].alias("text"))
    about = rows.agg(F.count(F.lit(1)).alias("n"), F.sum(F.octet_length("text")).alias("bytes")).first()
    shards, buckets = min(MOST_SHARDS, max(1, about["n"] // shard_rows)), max(8, int((about["bytes"] or 0) * 1.3) // bucket_bytes)
    dealt = rows.select(F.pmod(F.xxhash64("doc_id", "text"), F.lit(shards)).cast("long").alias("shard"), "doc_id", "text")
    sent = dealt.select("shard", "text").mapInArrow(common.tidy(sending(window, buckets)), "bucket bigint, shards binary, hashes binary")
    # hashes take about as much room as texts
    size = int((about["bytes"] or 0) * 1.3)
    partitions, files = min(MOST_PARTITIONS, 1 + size // PARTITION_BYTES), 8 + size // FILE_BYTES
    sorted_buckets = sent.repartition(partitions, "bucket").sortWithinPartitions("bucket")
    messages = common.cut(sorted_buckets.mapInArrow(common.tidy(confirming), "shard bigint, hashes binary, dests binary"), "passages-recurring", files)
    common.freed(docs.sparkSession)
    nothing = F.lit(None)
    both = dealt.select("shard", "doc_id", "text", nothing.cast("binary").alias("hashes"), nothing.cast("binary").alias("dests")).unionByName(messages.select("shard", nothing.cast(id_type).alias("doc_id"), nothing.cast("string").alias("text"), "hashes", "dests"))
    together = both.repartition(partitions, "shard").sortWithinPartitions("shard", F.col("hashes").isNull())
    schema = docs.select(F.lit(0).alias("kind"), *[F.lit(0).cast("long").alias(c) for c in ("shard", "provider", "part", "n_words")], F.lit(b"").alias("text"), docs[id_col].alias("doc_id")).schema
    offered = common.cut(together.mapInArrow(common.tidy(offering(window, arrow_id)), schema), "passages-offered", files)
    common.dropped(messages)
    common.freed(docs.sparkSession)
    finished = offered.filter(F.col("kind") == FINISHED).select("doc_id", "n_words", F.lit(0).cast("long").alias("n_removed"), "text")
    order = ["shard", F.col("kind") == DOCUMENT, "part"]
    todo = offered.filter(F.col("kind") != FINISHED).select("kind", "shard", "provider", "part", "n_words", "text", "doc_id")
    searched = todo.repartition(partitions, "shard").sortWithinPartitions(*order).mapInArrow(common.tidy(searching(window, arrow_id)), finished.schema).coalesce(files)
    return finished.unionByName(searched).select("doc_id", "n_words", "n_removed", F.col("text").cast("string").alias("kept"))


KEPT_SQL = """
WITH t AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
g AS (SELECT doc_id, i, md5(array_to_string(w[i + 1:i + 35], ' ')) AS s FROM (SELECT doc_id, w, UNNEST(range(len(w) - 34)) AS i FROM t WHERE len(w) >= 35)),
r AS (SELECT s FROM g GROUP BY s HAVING count(*) > 1),
c AS (SELECT DISTINCT doc_id, UNNEST(range(i, i + 35)) AS k FROM g JOIN r USING (s)),
w AS (SELECT doc_id, w[k + 1] AS x, k FROM (SELECT doc_id, w, UNNEST(range(len(w))) AS k FROM t)),
k AS (SELECT w.doc_id, count(*) AS n, string_agg(x, ' ' ORDER BY w.k) AS kept FROM w ANTI JOIN c ON w.doc_id = c.doc_id AND w.k = c.k GROUP BY w.doc_id)
SELECT t.doc_id, CAST(len(w) AS BIGINT) AS n_words, len(w) - coalesce(n, 0) AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256 FROM t LEFT JOIN k USING (doc_id)
"""

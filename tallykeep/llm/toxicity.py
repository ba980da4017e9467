"""Toxicity by compression distance.

Two zstandard dictionaries are trained, one on toxic and one on ordinary text. Every text is cut into windows of a few
words; a window's distance is the length that it compresses to with the ordinary dictionary less that with the toxic
one. A text's largest distances, their mean and spread and how many windows reach the thresholds in STEPS give its
score, by a logistic calibration that is fitted on labelled rows which the dictionaries haven't seen.

The toxic dictionary is trained on what tells toxic texts from ordinary ones: of each window of a toxic text the words
that are significantly more frequent in toxic texts. Frequency is the number of different words before a word, so that
copies count once. As toxic text is mostly ordinary text too, the ordinary dictionary's content follows the trained one,
so that both compress an ordinary window alike and a distance is due to toxic text. Both are used as raw content.
"""

from __future__ import annotations

import zlib
from dataclasses import asdict, dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tallykeep.llm import common

common.ship(__name__)

WINDOW = 5
#: Labelled rows that a model is fitted on at most, about, of each kind; chosen by a hash of the id. Bytes of their texts at most; rows beyond are left out.
TOXIC_ROWS, ORDINARY_ROWS, TRAIN_BYTES = 2500, 5000, 256 << 20
#: Bytes of a dictionary and of the segments that it is made of.
ORDINARY_BYTES, ORDINARY_SEGMENT = 8192, 24
TOXIC_BYTES, TOXIC_SEGMENT = 3000, 16
#: Times that a window's telling words are repeated in a sample of the trainer, which leaves very short ones out.
REPEATED = 3
#: Distances that windows are counted from.
STEPS = (2, 4)
#: A word is telling from so many different words before it on, so many times the ordinary share, and such a log-likelihood ratio.
LEAST_SEEN, LEAST_LIFT, LEAST_RATIO = 4, 3.0, 12.0
#: Pairs of words that are sorted at once, at least.
PAIRS_AT_ONCE = 1 << 18
THRESHOLD = 0.3
FEATURES = 6 + 2 * len(STEPS)


@dataclass(frozen=True)
class Model:
    toxic: bytes
    ordinary: bytes
    centre: tuple[float, ...]
    scale: tuple[float, ...]
    weights: tuple[float, ...]
    base: float


def windows(texts: list[bytes | None]) -> tuple[bytes, np.ndarray, np.ndarray]:
    """(lower-case data, start and length of each window, first window of each text with a last entry). Windows share a word."""
    firsts, starts, ends, data = common.word_bounds(texts)
    n = np.diff(firsts)
    each = np.where(n > 0, np.maximum(1, -(-(n - 1) // (WINDOW - 1))), 0)
    first = np.concatenate([[0], np.cumsum(each)])
    doc = np.repeat(np.arange(len(texts)), each)
    at = firsts[doc] + (np.arange(first[-1]) - first[doc]) * (WINDOW - 1)
    last = np.minimum(at + WINDOW, firsts[doc + 1]) - 1
    spans = np.stack([starts[at], ends[last] + 1 - starts[at]], 1).astype(np.uint64) if len(at) else np.zeros((0, 2), np.uint64)
    return data.lower(), spans, first


class Compressors:
    def __init__(self, *dictionaries: bytes):
        import zstandard as z

        self.z = z
        how = z.ZstdCompressionParameters(window_log=17, hash_log=16, chain_log=16, search_log=4, min_match=4, strategy=z.STRATEGY_GREEDY, write_content_size=0, write_checksum=0, write_dict_id=0)
        self.each = []
        for d in dictionaries:
            one = z.ZstdCompressionDict(d, dict_type=z.DICT_TYPE_RAWCONTENT)
            one.precompute_compress(compression_params=how)
            self.each.append(z.ZstdCompressor(dict_data=one, compression_params=how))

    def lengths(self, data: bytes, spans: np.ndarray) -> list[np.ndarray]:
        if not len(spans):
            return [np.zeros(0)] * len(self.each)
        out = []
        for c in self.each:
            done = c.multi_compress_to_buffer(self.z.BufferWithSegments(data, np.ascontiguousarray(spans).tobytes()), threads=1)
            out.append(np.fromiter(map(len, done), np.int64, len(spans)))
        return out


def measured(compressors: Compressors, texts: list[bytes | None]) -> np.ndarray:
    """The features of each text: three largest distances, mean, spread, log of the windows, share and log of the windows from each step on. Without words all are 0."""
    data, spans, first = windows(texts)
    toxic, ordinary = compressors.lengths(data, spans)
    gap = (ordinary - toxic).astype(float)
    n = np.diff(first)
    doc = np.repeat(np.arange(len(texts)), n)
    ranked = gap[np.lexsort((-gap, doc))]
    out = np.zeros((len(texts), FEATURES))
    some = n > 0
    for k in range(3):
        out[some, k] = ranked[first[:-1][some] + np.minimum(k, n[some] - 1)]
    total, square = np.bincount(doc, gap, len(texts)), np.bincount(doc, gap * gap, len(texts))
    out[some, 3] = total[some] / n[some]
    out[some, 4] = np.sqrt(np.maximum(0, square[some] / n[some] - out[some, 3] ** 2))
    out[:, 5] = np.log1p(n)
    for k, least in enumerate(STEPS):
        count = np.bincount(doc, gap >= least, len(texts))
        out[some, 6 + 2 * k] = count[some] / n[some]
        out[:, 7 + 2 * k] = np.log1p(count)
    return out


def telling(texts: list[bytes], others: list[bytes]) -> dict[bytes, float]:
    """Words of texts that are significantly more frequent there, with their log-likelihood ratio."""

    def seen(rows: list[bytes]) -> tuple[dict[bytes, int], int]:
        numbers, pairs, more, n = {b"": 0}, np.zeros(0, np.uint64), [], 0
        for t in rows:
            own = np.fromiter((numbers.setdefault(w, len(numbers)) for w in (b"", *t.lower().split())), np.uint64)
            more.append(own[:-1] << np.uint64(32) | own[1:])
            n += len(own)
            if n > max(PAIRS_AT_ONCE, len(pairs)):
                pairs, more, n = np.unique(np.concatenate([pairs, *more])), [], 0
        pairs = np.unique(np.concatenate([pairs, *more]))
        counts = np.bincount((pairs & np.uint64(0xFFFFFFFF)).astype(np.int64), minlength=len(numbers))
        return {w: c for w, c in zip(numbers, counts.tolist()) if c}, len(pairs) + 1

    (own, n), (rest, m) = seen(texts), seen(others)
    found = {}
    for w, c in own.items():
        r = rest.get(w, 0)
        if c >= LEAST_SEEN and c / n >= LEAST_LIFT * (r + 1) / m:
            here = (c + r) * n / (n + m)
            ratio = 2 * (c * np.log(c / here) + (r * np.log(r / (c + r - here)) if r else 0.0))
            if ratio >= LEAST_RATIO:
                found[w] = float(ratio)
    return found


def cut_up(texts: list[bytes]) -> list[bytes]:
    out = []
    for a, b in common.chunks(texts):
        data, spans, _ = windows(texts[a:b])
        out += [data[at : at + n] for at, n in spans.tolist()]
    return out


def dictionary(samples: list[bytes], size: int, segment: int) -> bytes:
    """A trained dictionary; where there is too little to train on, the samples themselves."""
    import zstandard as z

    try:
        return z.train_dictionary(size, samples, k=segment, d=6, level=3).as_bytes()
    except z.ZstdError:
        return (b"".join(samples[-200:]) or b"no text at all")[-size:]


def fitted(rows: list[tuple[int, bytes, int]], odds: float = 1.0) -> Model:
    """A model from (id, text, label). Rows with an even checksum train the dictionaries, the others calibrate. odds: times the odds of label 1 in rows are those in the corpus."""
    rows = sorted(rows)
    base = float(np.mean([y for *_, y in rows])) if rows else 0.0
    half = [zlib.crc32(b"half" + str(i).encode()) & 1 for i, *_ in rows]
    toxic = [t for (_, t, y), h in zip(rows, half) if y and not h]
    plain = [t for (_, t, y), h in zip(rows, half) if not y and not h]
    words = telling(toxic, plain)
    own = [[x for x in w.split() if x in words] for w in cut_up(toxic)]
    ordinary = dictionary(cut_up(plain), ORDINARY_BYTES, ORDINARY_SEGMENT)
    own = dictionary([b" " + (b" ".join(x) + b" ") * REPEATED for x in own if x], TOXIC_BYTES, TOXIC_SEGMENT)
    model = Model(own + ordinary, ordinary, (0.0,) * FEATURES, (1.0,) * FEATURES, (), base)
    rest = [(t, y) for (_, t, y), h in zip(rows, half) if h]
    if len({y for _, y in rest}) < 2:
        return model
    own = Compressors(model.toxic, model.ordinary)
    x = np.concatenate([measured(own, [t for t, _ in rest[a:b]]) for a, b in common.chunks([t for t, _ in rest])])
    y = np.array([y for _, y in rest], float)
    centre, scale = x.mean(0), x.std(0) + 1e-9
    x = np.concatenate([np.ones((len(x), 1)), (x - centre) / scale], 1)
    w = np.zeros(x.shape[1])
    ridge = np.full(len(w), 1.0)
    ridge[0] = 1e-6
    for _ in range(30):  # Newton steps
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        step = np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + np.diag(ridge), x.T @ (y - p) - ridge * w)
        w += step
        if np.abs(step).max() < 1e-8:
            break
    w[0] += np.log(odds)
    return Model(model.toxic, model.ordinary, tuple(centre), tuple(scale), tuple(w), base)


#: The columns of a Model.
MODEL = "toxic binary, ordinary binary, centre array<double>, scale array<double>, weights array<double>, base double"


def fitting(seen: dict[int, int]):
    """A row of MODEL from all (id, text, label) of a task. seen: labelled rows in the corpus, by label."""

    def run(batches):
        common.task_of("toxicity")
        rows = []
        for batch in batches:
            ids, texts, labels = batch.column(0).to_pylist(), batch.column(1).cast(pa.binary()).to_pylist(), batch.column(2).to_pylist()
            rows += [(i, t or b"", int(y)) for i, t, y in zip(ids, texts, labels)]
        got = {label: len({i for i, _, y in rows if y == label}) / max(1, seen.get(label, 0)) for label in (0, 1)}
        model = asdict(fitted(rows, got[0] / got[1] if got[0] and got[1] else 1.0))
        yield pa.RecordBatch.from_arrays(
            [pa.array([v], pa.binary() if isinstance(v, bytes) else pa.float64() if isinstance(v, float) else pa.list_(pa.float64())) for v in model.values()],
            list(model),
        )

    return run


def scores(model: Model, texts: list[bytes | None]) -> np.ndarray:
    if not model.weights:
        return np.full(len(texts), model.base)
    own = common.process_cache(f"toxic-{zlib.crc32(model.toxic)}-{zlib.crc32(model.ordinary)}", lambda: Compressors(model.toxic, model.ordinary))
    x = (measured(own, texts) - np.array(model.centre)) / np.array(model.scale)
    # distances beyond those seen keep the order that the fit gives them
    return 1 / (1 + np.exp(-np.clip(model.weights[0] + x @ np.array(model.weights[1:]), -30, 30)))


def scoring(model: Model):
    def run(batches):
        common.task_of("toxicity")
        for batch in batches:
            out = [scores(model, texts) for _, texts in common.pieces(batch.column(1))]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.concatenate(out) if out else np.zeros(0), pa.float64())], ["doc_id", "score"])

    return run


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2, F.lit(False))


def drawn(column: Column, share: float) -> Column:
    """Whether a row is in a share of all, by 63 bits of a hash, so that a share of billions of rows still is one."""
    return F.shiftrightunsigned(F.xxhash64(column), 1) <= F.lit(min(2**63 - 1, int(share * 2**63)))


def train(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", toxic_rows: int = TOXIC_ROWS, ordinary_rows: int = ORDINARY_ROWS, train_bytes: int = TRAIN_BYTES) -> Model:
    """A model from labelled rows that are not held out, at most about toxic_rows and ordinary_rows of them, and train_bytes of texts.

    Null labels and ids are left out; of an id with several labels the largest counts. An id with several texts trains
    with all of them. Texts are whole; those that would exceed train_bytes, in the order of a hash, are left out. One
    task fits the model, and only that comes to the driver.
    """
    known = labels.filter(labels[label_col].isin(0, 1) & labels[id_col].isNotNull() & ~held_out(labels[id_col])).groupBy(labels[id_col].alias("doc_id")).agg(F.max(label_col).alias("label"))
    seen = {int(r["label"]): r["count"] for r in known.groupBy("label").count().collect()}  # two rows at most
    share = {label: most / max(1, seen.get(label, 0)) for label, most in ((1, toxic_rows), (0, ordinary_rows))}
    part = lambda label: (F.col("label") == label) & drawn(F.col("doc_id"), share[label])
    chosen = F.broadcast(known.filter(part(1) | part(0)))  # its size is bounded by the two parameters
    rows = docs.select(docs[id_col].alias("doc_id"), docs[text_col].alias("text")).join(chosen, "doc_id").select("doc_id", "text", "label", F.octet_length("text").alias("size"))
    if (rows.agg(F.sum("size")).first()[0] or 0) > train_bytes:
        # the sizes of the chosen rows, some thousands, say up to which hash their texts fit
        sizes, total, kept = rows.select("doc_id", "size", F.xxhash64("doc_id", "text").alias("hash")).orderBy("hash", "doc_id").collect(), 0, None
        for r in sizes:
            total += r["size"] or 0
            if total > train_bytes:
                break
            kept = r["hash"]
        rows = rows.filter(F.xxhash64("doc_id", "text") <= F.lit(kept)) if kept is not None else rows.limit(0)
    with common.small_batches(docs.sparkSession):
        made = rows.select("doc_id", "text", "label").repartition(1).mapInArrow(common.tidy(fitting(seen)), MODEL).collect()
    if not made:  # no partition of an empty table
        return fitted([])
    r = made[0]
    return Model(bytes(r["toxic"]), bytes(r["ordinary"]), tuple(r["centre"]), tuple(r["scale"]), tuple(r["weights"]), r["base"])


def score(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, score) for each row, 0 to 1; higher: toxic is likelier. Null and empty texts have the score of a text without windows."""
    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(docs[id_col].alias("doc_id"), docs[text_col].alias("text")).mapInArrow(common.tidy(scoring(model)), f"doc_id {kind}, score double")


def accepting(model: Model, column: int, threshold: float):
    def run(batches):
        common.task_of("toxicity")
        for batch in batches:
            out = [scores(model, texts) for _, texts in common.pieces(batch.column(column))]
            if out:
                yield batch.filter(pa.array(np.concatenate(out) < threshold))

    return run


def accepted(docs: DataFrame, model: Model, threshold: float = 0.5, text_col: str = "text") -> DataFrame:
    """The rows of docs, with all their columns, whose score is below threshold."""
    return docs.mapInArrow(common.tidy(accepting(model, docs.columns.index(text_col), threshold)), docs.schema)

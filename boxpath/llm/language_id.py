"""Language identification by a bidirectional gated recurrent network over bytes.

The network is trained in numpy by backpropagation through time on a bounded
sample of labelled rows (sample_rows). It labels every byte position of every
whole text; a document's probabilities are the mean over its positions. Texts
are read in segments of `segment` bytes with `overlap` bytes of context on
either side that are read but not counted, so a document of any length needs
bounded memory and every position is labelled once.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StringType, StructField, StructType

from .common import small_batches, texts, tidy

HIDDEN = 8


def _sigmoid(x):
    return 0.5 * np.tanh(0.5 * x) + 0.5


def new_network(classes: int, hidden: int = HIDDEN, seed: int = 7) -> dict[str, np.ndarray]:
    rng = np.random.default_rng(seed)
    net = {}
    for side in "fb":
        net[f"in_{side}"] = rng.normal(0, 0.3, (256, 3 * hidden)).astype(np.float32)  # a row for each byte: update, reset, candidate
        net[f"gates_{side}"] = rng.normal(0, hidden**-0.5, (hidden, 2 * hidden)).astype(np.float32)
        net[f"new_{side}"] = rng.normal(0, hidden**-0.5, (hidden, hidden)).astype(np.float32)
    net["out"] = rng.normal(0, hidden**-0.5, (2 * hidden, classes)).astype(np.float32)
    net["bias"] = np.zeros(classes, dtype=np.float32)
    return net


def _read(net, side: str, bytes_: np.ndarray, keep: bool):
    """Hidden states after each of bytes_ (time x batch), and what backpropagation needs of them."""
    table, gates, new = net[f"in_{side}"], net[f"gates_{side}"], net[f"new_{side}"]
    h = new.shape[0]
    state = np.zeros((bytes_.shape[1], h), dtype=np.float32)
    states, kept = np.empty((*bytes_.shape, h), dtype=np.float32), []
    for t in range(len(bytes_)):
        x = table[bytes_[t]]
        g = _sigmoid(x[:, : 2 * h] + state @ gates)
        z, r = g[:, :h], g[:, h:]
        c = np.tanh(x[:, 2 * h :] + (r * state) @ new)
        if keep:
            kept.append((state, z, r, c))
        state = state + z * (c - state)
        states[t] = state
    return states, kept


def _unroll(net, side: str, bytes_, kept, upstream, grad) -> None:
    """Backpropagation through time of one direction, into grad."""
    gates, new = net[f"gates_{side}"], net[f"new_{side}"]
    h = new.shape[0]
    carry = np.zeros_like(upstream[0])
    for t in range(len(bytes_) - 1, -1, -1):
        before, z, r, c = kept[t]
        d = upstream[t] + carry
        dc = d * z * (1 - c * c)
        dz = d * (c - before) * z * (1 - z)
        back = dc @ new.T
        dr = back * before * r * (1 - r)
        dg = np.hstack([dz, dr])
        grad[f"new_{side}"] += (r * before).T @ dc
        grad[f"gates_{side}"] += before.T @ dg
        np.add.at(grad[f"in_{side}"], bytes_[t], np.hstack([dg, dc]))
        carry = d * (1 - z) + back * r + dg @ gates.T


def loss_and_gradient(net, bytes_: np.ndarray, labels: np.ndarray):
    """Mean cross-entropy over all positions of a batch (time x batch) and its gradient."""
    fwd, kept_f = _read(net, "f", bytes_, True)
    bwd, kept_b = _read(net, "b", bytes_[::-1], True)
    both = np.concatenate([fwd, bwd[::-1]], axis=2)
    logits = both @ net["out"] + net["bias"]
    logits -= logits.max(axis=2, keepdims=True)
    p = np.exp(logits)
    p /= p.sum(axis=2, keepdims=True)
    at = np.arange(len(labels))
    n = p.shape[0] * p.shape[1]
    loss = -np.log(p[:, at, labels] + 1e-12).mean()
    p[:, at, labels] -= 1
    p /= n
    h = fwd.shape[2]
    grad = {k: np.zeros_like(v) for k, v in net.items()}
    flat = p.reshape(-1, p.shape[2])
    grad["out"] += both.reshape(-1, 2 * h).T @ flat
    grad["bias"] += flat.sum(axis=0)
    up = p @ net["out"].T
    _unroll(net, "f", bytes_, kept_f, up[:, :, :h], grad)
    _unroll(net, "b", bytes_[::-1], kept_b, up[::-1, :, h:], grad)
    return loss, grad


def train(samples: list[tuple[bytes, int]], classes: int, steps: int = 220, batch: int = 128, length: int = 32, rate: float = 0.02, seed: int = 7):
    """Adam over random windows of the samples."""
    rng = np.random.default_rng(seed)
    net = new_network(classes, seed=seed)
    first, second = ({k: np.zeros_like(v) for k, v in net.items()} for _ in range(2))
    by = [[s for s, c in samples if c == k and s] for k in range(classes)]
    filled = [k for k in range(classes) if by[k]]
    for step in range(1, steps + 1):
        labels = rng.choice(filled, batch) if filled else np.zeros(0, dtype=int)
        if not len(labels):
            break
        data = np.full((length, batch), 32, dtype=np.uint8)
        for j, k in enumerate(labels):
            s = by[k][rng.integers(len(by[k]))]
            at = rng.integers(max(1, len(s) - length + 1))
            part = np.frombuffer(s[at : at + length], dtype=np.uint8)
            data[: len(part), j] = part
        _, grad = loss_and_gradient(net, data, labels)
        for k, g in grad.items():
            first[k] = 0.9 * first[k] + 0.1 * g
            second[k] = 0.99 * second[k] + 0.01 * g * g
            net[k] -= (rate * (1 - 0.7 * step / steps) * (first[k] / (1 - 0.9**step)) / (np.sqrt(second[k] / (1 - 0.99**step)) + 1e-8)).astype(np.float32)
    return net


def position_probabilities(net, bytes_: np.ndarray) -> np.ndarray:
    fwd, _ = _read(net, "f", bytes_, False)
    bwd, _ = _read(net, "b", bytes_[::-1], False)
    h = fwd.shape[2]
    p = np.exp(fwd @ net["out"][:h] + bwd[::-1] @ net["out"][h:] + net["bias"])
    p /= p.sum(axis=2, keepdims=True)
    return p


def pooled(net, data: list[bytes], segment: int = 128, overlap: int = 8, rows: int = 1024) -> np.ndarray:
    """Mean position probabilities of each text; segments of all texts share batches."""
    classes = len(net["bias"])
    total = np.zeros((len(data), classes))
    width = segment + 2 * overlap
    owner, first, joined, at = [], [], [], 0
    for k, text in enumerate(data):
        joined.append(text)
        starts = np.arange(0, len(text), segment)
        owner.append(np.full(len(starts), k))
        first.append(starts + at)
        at += len(text)
    owner, first = np.concatenate(owner) if owner else np.zeros(0, int), np.concatenate(first) if first else np.zeros(0, int)
    flat = np.frombuffer(b" " * overlap + b"".join(joined) + b" " * width, dtype=np.uint8)
    begin = np.concatenate(([0], np.cumsum([len(t) for t in data]))).astype(np.int64)
    for k in range(0, len(owner), rows):
        own, start = owner[k : k + rows], first[k : k + rows]
        place = start[None, :] + np.arange(-overlap, segment + overlap)[:, None]  # positions in the joined texts
        inside = (place >= begin[own]) & (place < begin[own + 1])
        batch = np.where(inside, flat[place + overlap], np.uint8(32))
        p = position_probabilities(net, batch)[overlap : overlap + segment]
        sums = np.einsum("tbc,tb->bc", p, inside[overlap : overlap + segment].astype(np.float32))
        np.add.at(total, own, sums)
    lengths = np.array([max(1, len(t)) for t in data])
    return total / lengths[:, None]


def held_out(key: str = "doc_id"):
    """Whether a row is kept from learning; a null key counts as held out."""
    return F.coalesce(F.crc32(F.col(key).cast("string").cast("binary")) % 5 == 0, F.lit(True))


def fit(docs: DataFrame, sample_rows: int = 4000, sample_chars: int = 300):
    """Languages and a network learnt from at most about sample_rows labelled rows outside the held-out fold (an equal share of every language)."""
    rows = docs.where(~held_out() & F.col("lang").isNotNull() & (F.length("text") > 0))
    counts = {r["lang"]: r["n"] for r in rows.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    langs = sorted(counts)
    if not langs:
        return [], new_network(1)
    share = max(1, sample_rows // len(langs))
    u = F.pmod(F.xxhash64("doc_id", F.lit("lang sample")), F.lit(1 << 30)) / float(1 << 30)
    wanted = F.create_map(*[x for k in langs for x in (F.lit(k), F.lit(min(1.0, share / counts[k])))])
    start = F.pmod(F.xxhash64("doc_id", F.lit("place")), F.greatest(F.length("text") - sample_chars, F.lit(1))) + 1
    taken = rows.where(u < wanted[F.col("lang")]).select("doc_id", "lang", F.substr("text", start.cast("int"), F.lit(sample_chars)).alias("s")).limit(2 * sample_rows).collect()
    number = {k: i for i, k in enumerate(langs)}
    samples = [(r["s"].encode(), number[r["lang"]]) for r in sorted(taken, key=lambda r: (r["doc_id"], r["s"], r["lang"]))]
    return langs, train(samples, len(langs))


def _languages(texts_: list[str | None], langs: list[str], net) -> tuple[list[str | None], list[float]]:
    """Language and score of each text. Null texts and texts without a letter: und, 0; letters, but no language learned: null, 0."""
    spoken = [any(map(str.isalpha, t)) if t else False for t in texts_]
    label, score = [None if ok else "und" for ok in spoken], [0.0] * len(texts_)
    if langs:
        p = pooled(net, [t.encode() for t, ok in zip(texts_, spoken) if ok])
        best, top = p.argmax(axis=1), p.max(axis=1) if len(p) else []
        for j, i in enumerate(i for i, ok in enumerate(spoken) if ok):
            label[i], score[i] = langs[best[j]], float(min(1.0, top[j]))
    return label, score


def _pieces(column, most_chars: int = 2_000_000):
    """(first row, texts) of the parts of a batch's text column, some most_chars each."""
    rows, size, first = [], 0, 0
    for k, text in enumerate(column):
        rows.append(text.as_py())
        size += len(rows[-1] or "")
        if size > most_chars:
            yield first, rows
            rows, size, first = [], 0, k + 1
    yield first, rows


def predict(docs: DataFrame, langs: list[str], net) -> DataFrame:
    """doc_id, held_out, lang_pred, score for every row. Null texts, texts without a letter, and all when no language was learned: und, 0."""

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            for first, rows in _pieces(batch["text"]):
                label, score = _languages(rows, langs, net)
                yield pa.RecordBatch.from_arrays([batch["doc_id"].slice(first, len(rows)), pa.array([x or "und" for x in label], pa.string()), pa.array(score, pa.float64())], names=["doc_id", "lang_pred", "score"])

    return texts(docs).mapInArrow(tidy(run), "doc_id long, lang_pred string, score double").select("doc_id", held_out().alias("held_out"), "lang_pred", "score")


def with_language(docs: DataFrame, column: str = "lang_pred", sample_rows: int = 4000) -> DataFrame:
    """The rows of docs (doc_id, text, lang and any more) with the language read in each; und without a letter, null where none was learned."""
    langs, net = fit(_labelled(docs), sample_rows)
    names = [*docs.columns, column]

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            for first, rows in _pieces(batch["text"]):
                label, _ = _languages(rows, langs, net)
                yield pa.RecordBatch.from_arrays([*batch.slice(first, len(rows)).columns, pa.array(label, pa.string())], names=names)

    schema = StructType([StructField(f.name, f.dataType) for f in docs.schema.fields] + [StructField(column, StringType())])
    return docs.mapInArrow(tidy(run), schema)


def _labelled(docs: DataFrame) -> DataFrame:
    small_batches(docs.sparkSession)
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), F.col("lang").cast("string").alias("lang"))


def language_id(docs: DataFrame, sample_rows: int = 4000) -> DataFrame:
    """Fit on the labelled rows of docs (doc_id, text, lang) and predict all of them; no other column is read."""
    labelled = _labelled(docs)
    langs, net = fit(labelled, sample_rows)
    return predict(docs, langs, net)

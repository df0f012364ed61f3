"""Token counts without ids: pieces are counted once per distinct pre-token and joined to per-document frequencies.

A pre-token here is a run of non-blank characters, which the tokenizer never
joins with its neighbours. The most frequent ones (a table of at most
head_rows entries, whatever the corpus) are broadcast; the frequencies of all
others are joined by a shuffle. Both parts are exact.
"""

from __future__ import annotations

import re
from collections import Counter

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise, open_tokenizer, texts, tidy, tokenizer_path

#: White space other than blank, tab, line feed and return: such texts go to the library whole.
RARE_BLANKS = re.compile("[\x0b\x0c\x1c-\x1f\x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000]")


def _specials(tokenizer) -> list[str]:
    return [t.content for t in tokenizer.get_added_tokens_decoder().values()]


def _splits(text: str, specials) -> bool:
    return not (RARE_BLANKS.search(text) or any(s in text for s in specials))


def vocabulary(docs: DataFrame, path: str, flush: int = 600_000) -> DataFrame:
    """(word, total, pieces) of every distinct pre-token of every text; pieces are counted after the distinct words are known."""

    def words(batches):
        import pyarrow as pa

        specials, seen = _specials(open_tokenizer(path)), Counter()
        out = lambda: pa.RecordBatch.from_pydict({"word": pa.array(list(seen), pa.string()), "total": pa.array(list(seen.values()), pa.int64())})
        for batch in batches:
            for text in batch["text"]:
                text = text.as_py()
                if text and _splits(text, specials):
                    seen.update(text.split())
                    if len(seen) > flush:
                        yield out()
                        seen.clear()
        yield out()

    def pieces(batches):
        import pyarrow as pa

        t = open_tokenizer(path)
        for batch in batches:
            word = batch["word"].to_pylist()
            n = []
            for k in range(0, len(word), 2000):
                n += [len(e.ids) for e in t.encode_batch_fast(word[k : k + 2000], add_special_tokens=False)]
            yield pa.RecordBatch.from_arrays([batch["word"], batch["total"], pa.array(n, pa.int32())], names=["word", "total", "pieces"])

    seen = docs.select("text").mapInArrow(tidy(words), "word string, total long").groupBy("word").agg(F.sum("total").alias("total"))
    return seen.mapInArrow(tidy(pieces), "word string, total long, pieces int")


def head_threshold(vocab: DataFrame, head_rows: int) -> int:
    """Least frequency that keeps the broadcast table within head_rows rows."""
    by = {r["b"]: r["n"] for r in vocab.groupBy(F.floor(F.log2("total")).cast("int").alias("b")).agg(F.count("*").alias("n")).collect()}
    rows, least = 0, None
    for b in sorted(by, reverse=True):
        rows += by[b]
        if rows > head_rows:
            break
        least = b
    return 1 << 62 if least is None else 1 << least


def token_counts(docs: DataFrame, tokenizer: str = "word_bpe_49k.json", limit: int = 2048, head_rows: int = 300_000) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit for every row of docs; null text counts as empty, repeated rows repeat."""
    path = tokenizer_path(tokenizer)
    docs = texts(docs)
    vocab = materialise(vocabulary(docs, path), "vocabulary")
    least = head_threshold(vocab, head_rows)
    rows = vocab.where(F.col("total") >= least).select("word", "pieces").toArrow()
    head = docs.sparkSession.sparkContext.broadcast(dict(zip(rows["word"].to_pylist(), rows["pieces"].to_pylist())))

    def frequencies(batches):
        import pyarrow as pa

        known, t = head.value, open_tokenizer(path)
        specials = _specials(t)
        for batch in batches:
            ids, sizes, sums, rest, often = [], [], [], [], []
            for doc_id, text in zip(batch["doc_id"].to_pylist(), batch["text"]):
                text = text.as_py() or ""
                tail, n = {}, 0
                if _splits(text, specials):
                    for w, f in Counter(text.split()).items():
                        p = known.get(w)
                        if p is None:
                            tail[w] = f
                        else:
                            n += p * f
                else:
                    n = len(t.encode(text, add_special_tokens=False).ids)
                ids.append(doc_id)
                sizes.append(len(text.encode()))
                sums.append(n)
                rest.append(list(tail))
                often.append(list(tail.values()))
            yield pa.RecordBatch.from_arrays(
                [pa.array(ids, pa.int64()), pa.array(sizes, pa.int64()), pa.array(sums, pa.int64()), pa.array(rest, pa.list_(pa.string())), pa.array(often, pa.list_(pa.int32()))],
                names=["doc_id", "n_bytes", "head_tokens", "rest", "often"],
            )

    counted = docs.mapInArrow(frequencies, "doc_id long, n_bytes long, head_tokens long, rest array<string>, often array<int>")
    counted = materialise(counted.withColumn("row", F.monotonically_increasing_id()), "frequencies")
    tail = counted.select("row", F.explode(F.arrays_zip("rest", "often")).alias("x")).select("row", F.col("x.rest").alias("word"), F.col("x.often").alias("often"))
    tail = tail.join(vocab.where(F.col("total") < least).select("word", "pieces"), "word").groupBy("row").agg(F.sum(F.col("often") * F.col("pieces")).alias("tail_tokens"))
    n = (F.col("head_tokens") + F.coalesce("tail_tokens", F.lit(0))).cast("long")
    return counted.select("row", "doc_id", "n_bytes", "head_tokens").join(tail, "row", "left").select("doc_id", "n_bytes", n.alias("n_tokens"), (n > limit).alias("over_limit"))

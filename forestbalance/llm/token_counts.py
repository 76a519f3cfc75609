"""Token counts from pre-token frequencies, without ids.

Byte-level BPE never merges across pre-tokens, so the count of a text is the sum over its pre-tokens of frequency times pieces.
The distinct pre-tokens of all documents are gathered first and each is counted once. Documents then meet that dictionary by a
join: its most frequent entries, of a fixed number and size, are sent to the tasks and joined inside them; the rest of a
document's frequencies are joined by pre-token.
"""

from __future__ import annotations

import functools
import re
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise, text_slices
from .merge_kernel import Merger

#: Entries of the dictionary that are sent to tasks, and the most bytes of one: their product bounds the broadcast.
FREQUENT = 262_144
FREQUENT_BYTES = 32
#: Distinct pre-tokens that a task holds before it passes their counts on.
HELD = 400_000
#: Bytes of text that a task splits at a time.
AT_ONCE = 8_000_000

# The pre-token rule of the byte-level vocabulary, spelled out for code points below U+0250.
_LETTER = "A-Za-zªµºÀ-ÖØ-öø-ɏ"
_NUMBER = "0-9²³¹¼-¾"
PRE_TOKEN = re.compile(rf"'s|'t|'re|'ve|'m|'ll|'d| ?[{_LETTER}]+| ?[{_NUMBER}]+| ?[^\s{_LETTER}{_NUMBER}]+|\s+(?!\S)|\s+")
#: Code points where engines agree on letters, numbers and white space.
PLAIN = re.compile("[\t\n\r\x20-\x7e¡-ɏ]*")


def open_tokenizer(path: str):
    """The tokenizer of a .json file, one thread, no truncation or padding."""
    import os

    os.environ.setdefault("RAYON_NUM_THREADS", "1")
    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    from tokenizers import Tokenizer

    found = Tokenizer.from_file(path)
    found.no_truncation()
    found.no_padding()
    return found


class PreTokens:
    """Splits texts as the tokenizer does: special strings first, each one token, then the byte-level rule on what is between.

    Texts of common code points are split by PRE_TOKEN, others by the tokenizer's own splitter.
    """

    def __init__(self, path: str):
        self.tokenizer = open_tokenizer(path)
        if self.tokenizer.normalizer is not None:
            raise ValueError("a normaliser would change texts before they are split")
        added = list(self.tokenizer.get_added_tokens_decoder().values())
        if any(t.single_word or t.lstrip or t.rstrip for t in added):
            raise ValueError("special strings that take more than themselves are not supported")
        self.special = [t.content for t in added]
        self.cut = re.compile("|".join(map(re.escape, sorted(self.special, key=len, reverse=True)))) if added else None

    def __call__(self, text: str) -> tuple[list[str], int]:
        """The pre-tokens of a text and the number of special strings in it."""
        parts = self.cut.split(text) if self.cut and any(s in text for s in self.special) else [text]
        own = PRE_TOKEN.findall(parts[0]) if PLAIN.fullmatch(parts[0]) else self.library(parts[0])
        for part in parts[1:]:
            own += PRE_TOKEN.findall(part) if PLAIN.fullmatch(part) else self.library(part)
        return own, len(parts) - 1

    def library(self, text: str) -> list[str]:
        return [text[a:b] for _, (a, b) in self.tokenizer.pre_tokenizer.pre_tokenize_str(text)]


@functools.lru_cache(4)
def splitter(path: str) -> PreTokens:
    return PreTokens(path)


@functools.lru_cache(4)
def merger(path: str) -> Merger:
    return Merger(open_tokenizer(path))


def piece_counts(path: str, pre_tokens: list[str]):
    """Pieces of each pre-token."""
    return merger(path).merge([p.encode() for p in pre_tokens])[1]


def pre_token_counts(texts: DataFrame, path: str, held: int = HELD) -> DataFrame:
    """(pre, n) of the one column of texts: every distinct pre-token once, with its frequency; null has none."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        split, counts = splitter(path), Counter()

        def out() -> pa.RecordBatch:
            made = pa.RecordBatch.from_arrays([pa.array(counts, pa.string()), pa.array(counts.values(), pa.int64())], names=["pre", "n"])
            counts.clear()
            return made

        for batch in batches:
            for at, n in text_slices(batch.column(0), AT_ONCE):
                for text in batch.column(0).slice(at, n).to_pylist():
                    counts.update(split(text or "")[0])
                if len(counts) > held:
                    yield out()
        yield out()

    return texts.mapInArrow(run, "pre string, n long").groupBy("pre").agg(F.sum("n").alias("n"))


def count_dictionary(texts: DataFrame, path: str, held: int = HELD) -> DataFrame:
    """(pre, n, pieces): each distinct pre-token of the texts, its frequency, and its pieces, counted once."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            pieces = pa.array(piece_counts(path, batch.column(0).to_pylist()), pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pieces], names=["pre", "n", "pieces"])

    return pre_token_counts(texts, path, held).mapInArrow(run, "pre string, n long, pieces long")


def document_frequencies(rows: DataFrame, path: str, frequent: dict[str, int]) -> DataFrame:
    """Records of rows (row, text, and what is carried): one of kind 0 a row, with the tokens that special strings and frequent
    pre-tokens make, and one of kind 1 for each other distinct pre-token, with its frequency and nothing carried."""
    carried = rows.columns[2:]
    types = "".join(f", `{f.name}` {f.dataType.simpleString()}" for f in rows.schema.fields[2:])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        split, known = splitter(path), frequent.get
        for batch in batches:
            names, texts = batch.column(0).to_pylist(), batch.column(1)
            for start, n in text_slices(texts, AT_ONCE):
                kind, row, pre, count, source = [], [], [], [], []
                for k, text in enumerate(texts.slice(start, n).to_pylist(), start):
                    own, total = split(text or "")
                    before = len(pre)
                    for p, times in Counter(own).items():
                        pieces = known(p)
                        if pieces is None:
                            pre.append(p)
                            count.append(times)
                        else:
                            total += times * pieces
                    rare = len(pre) - before
                    kind += [*[1] * rare, 0]
                    row += [names[k]] * (rare + 1)
                    source += [*[None] * rare, k]
                    # No two rows of kind 0 share a key, so they do not gather in one task.
                    pre.append(str(names[k]))
                    count.append(total)
                at = pa.array(source, pa.int64())
                made = [pa.array(kind, pa.int32()), pa.array(row, pa.int64()), pa.array(pre, pa.string()), pa.array(count, pa.int64())]
                made += [batch.column(2 + k).take(at) for k in range(len(carried))]
                yield pa.RecordBatch.from_arrays(made, names=["kind", "row", "pre", "count", *carried])

    return rows.mapInArrow(run, f"kind int, row long, pre string, count long{types}")


def count_tokens(docs: DataFrame, tokenizer_path: str, text_col: str = "text", limit: int = 1024, carry: tuple[str, ...] = (), most_frequent: int = FREQUENT, held: int = HELD) -> DataFrame:
    """``docs`` (its columns ``carry``, all by default) with ``n_bytes`` (UTF-8), ``n_tokens`` and ``over_limit`` (more than
    ``limit`` tokens).

    Null and empty texts have zero of both. Repeated rows count each; an empty table gives no rows. Columns of ``docs`` with
    the names of the new ones are replaced. The tokenizer file must be readable at the same path on every executor.
    """
    text = F.col(f"`{text_col}`")
    words = materialise(count_dictionary(docs.select(text.alias("text")), tokenizer_path, held), "pretokens")
    top = words.filter(F.octet_length("pre") <= FREQUENT_BYTES).orderBy(F.desc("n"), "pre").limit(most_frequent).select("pre", "pieces").toArrow()
    frequent = dict(zip(*(top.column(k).to_pylist() for k in range(2))))
    keep = [c for c in carry or docs.columns if c not in ("n_bytes", "n_tokens", "over_limit")]
    size = F.coalesce(F.octet_length(text), F.lit(0)).cast("long")
    rows = docs.select(F.monotonically_increasing_id().alias("row"), text.alias("text"), size.alias("c"), *(F.col(f"`{c}`").alias(f"c{k}") for k, c in enumerate(keep)))
    parts = document_frequencies(rows, tokenizer_path, frequent)
    dictionary = words.select(F.lit(1).alias("kind"), "pre", "pieces")
    lost = F.raise_error(F.lit("a pre-token is not in the dictionary")).cast("long")
    tokens = F.when(F.col("kind") == 0, F.col("count")).otherwise(F.col("count") * F.coalesce("pieces", lost))
    first = [F.first(c, ignorenulls=True).alias(c) for c in ("c", *(f"c{k}" for k in range(len(keep))))]
    found = parts.join(dictionary, ["kind", "pre"], "left").groupBy("row").agg(F.sum(tokens).alias("n_tokens"), *first)
    return found.select(*(F.col(f"c{k}").alias(c) for k, c in enumerate(keep)), F.col("c").alias("n_bytes"), "n_tokens", (F.col("n_tokens") > limit).alias("over_limit"))

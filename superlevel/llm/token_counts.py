"""Token counts without the tokens.

Arrow batches are cut into pieces of about equal bytes. Every text is split where no vocabulary piece can reach across
(before a run of spaces that follows another character), so a long text is many short ones; distinct segments are
encoded once for a worker and only their lengths are kept. Which splits are safe is read from the vocabulary itself.
"""

from __future__ import annotations

import json
import re
from collections.abc import Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame

from superlevel.llm.frames import only, slices

SEGMENT = re.compile(r" *[^ ]+| +")
SPACE = "▁"


class PieceCounter:
    """Lengths for a sentencepiece model that adds a leading space and turns spaces into a symbol of their own."""

    def __init__(self, path: str, most_segments: int = 400_000):
        import sentencepiece

        self.model = sentencepiece.SentencePieceProcessor(model_file=path)
        pieces = [self.model.id_to_piece(i) for i in range(self.model.get_piece_size())]
        self.safe = not any(SPACE in p.lstrip(SPACE) for p in pieces) and self._plain()
        self.most_segments = most_segments
        self.known: dict[str, int] = {}

    def _plain(self) -> bool:
        """Whether the model keeps texts as they are but for the leading space: no charsmap, no spaces removed."""
        count = lambda s: len(self.model.encode(s))
        return self.model.decode(self.model.encode("a  b ")) == "a  b " and count("a b") == count("a") + count("b") and self.model.encode("ﬁ") != self.model.encode("fi")

    def _segments(self, text: str) -> list[str]:
        """Each without its first space, which the model adds itself."""
        if "  " not in text and text[:1] != " " and text[-1:] != " ":
            return text.split(" ")
        return [s[1:] for s in SEGMENT.findall(" " + text)]

    def count(self, texts: list[str]) -> list[int]:
        """Token counts; a text that holds the space symbol itself is encoded in one go."""
        whole = [not t or not self.safe or SPACE in t for t in texts]
        cut = [[] if w else self._segments(t) for t, w in zip(texts, whole, strict=True)]
        if len(self.known) > self.most_segments:
            self.known.clear()
        known = self.known
        new = list({s for x in cut for s in x} - known.keys())
        for s in range(0, len(new), 50_000):
            part = new[s : s + 50_000]
            known.update(zip(part, map(len, self.model.encode(part, num_threads=1)), strict=True))
        known[""] = 1  # a lone space at the end of a text
        return [len(self.model.encode(t)) if w else sum(map(known.__getitem__, x)) for t, w, x in zip(texts, whole, cut, strict=True)]


class WordCounter:
    """Lengths for a tokenizers file whose words never reach across white space; others are encoded whole, in batches."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        with open(path, encoding="utf-8") as f:
            self.split = json.load(f)["model"].get("end_of_word_suffix") is not None
        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.no_truncation()
        self.tokenizer.no_padding()
        self.known: dict[str, int] = {}

    def _lengths(self, texts: list[str]) -> list[int]:
        return [len(x.ids) for x in self.tokenizer.encode_batch(texts, add_special_tokens=False)]

    def count(self, texts: list[str]) -> list[int]:
        if not self.split:
            return self._lengths(texts)
        if len(self.known) > 400_000:
            self.known.clear()
        cut = [[t] if re.search("[\x1c-\x1f]", t) else t.split() for t in texts]  # str.split() cuts there, the tokenizer doesn't
        new = list({s for x in cut for s in x} - self.known.keys())
        self.known.update(zip(new, self._lengths(new), strict=True))
        return [sum(map(self.known.__getitem__, x)) for x in cut]


def token_counts(docs: DataFrame, vocabulary: str, limit: int = 4096, id_col: str = "doc_id", text_col: str = "text", batch_bytes: int = 2_000_000) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit (n_tokens > limit) of every row.

    ``vocabulary``: a .model file of sentencepiece or a .json file of tokenizers. A null text counts as empty: no bytes
    and no tokens. Ids may be null or repeat; other columns are left out; an empty table gives an empty result.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counter = PieceCounter(vocabulary) if vocabulary.endswith(".model") else WordCounter(vocabulary)
        for batch in batches:
            for s, e in slices(batch, "text", batch_bytes):
                part = batch.slice(s, e - s)
                n = counter.count(part.column("text").to_pylist())
                size = pc.binary_length(part.column("text")).cast(pa.int64())
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), size, pa.array(n, pa.int64()), pa.array([x > limit for x in n], pa.bool_())], ["doc_id", "n_bytes", "n_tokens", "over_limit"])

    return only(docs, id_col, text_col).mapInArrow(run, "doc_id long, n_bytes long, n_tokens long, over_limit boolean")

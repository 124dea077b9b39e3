"""Chat formatting with loss masks aligned by offsets.

A conversation is rendered whole, encoded once with offsets, and the sorted spans of its trained turns
are met with the sorted token spans by binary search. The template's marks are special tokens of the
encoder, so no token crosses the edge of a text. Marks and other control strings inside texts are
broken by an escape character, reversibly.

Nulls and ties: a null text or role counts as empty; rows of one conversation with the same turn are
ordered by role and text; every row with a null ``conv_id`` is a conversation of its own. Empty texts stay
turns. A conversation is rendered and encoded whole, so one must fit a task.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from semkeys.llm.files import small_batches
from semkeys.plans.scratch import new_path, save

ESCAPE = "␛"
ENCODED_AT_ONCE = 32


@dataclass(frozen=True)
class ChatTemplate:
    """Marks round role and text, control strings that no text may show, and the roles to train on."""

    begin: str = "<|turn|>"
    body: str = "<|body|>"
    end: str = "<|done|>"
    # fixed values: control strings of common public chat templates
    others: tuple[str, ...] = ("<|endoftext|>", "<|startoftext|>", "<|im_start|>", "<|im_end|>", "<s>", "</s>", "[INST]", "[/INST]", "<<SYS>>", "<</SYS>>")
    train: tuple[str, ...] = ("assistant",)

    @property
    def marks(self) -> tuple[str, ...]:
        return self.begin, self.body, self.end

    def escape(self, text: str) -> str:
        """``text`` without any control string: the escape is doubled, then put after a control's first character."""
        if ESCAPE in text:
            text = text.replace(ESCAPE, ESCAPE + ESCAPE)
        if "<" in text or "[" in text or not self._usual:
            text = self._control.sub(rf"\1{ESCAPE}", text)
        return text

    def unescape(self, text: str) -> str:
        return re.sub(f"{ESCAPE}({ESCAPE}?)", r"\1", text) if ESCAPE in text else text

    @property
    def _control(self) -> re.Pattern:
        names = "|".join(re.escape(c) for c in (*self.marks, *self.others))
        return re.compile(f"(?=(?:{names}))(.)", re.S)

    @property
    def _usual(self) -> bool:
        return all(c[0] in "<[" for c in (*self.marks, *self.others))

    def render(self, turns: list[tuple[str, str]]) -> tuple[str, list[tuple[int, int]]]:
        """The formatted conversation and the spans of the texts to train on."""
        parts, spans, at = [], [], 0
        for role, text in turns:
            head, said = f"{self.begin}{self.escape(role)}{self.body}", self.escape(text)
            if role in self.train:
                spans.append((at + len(head), at + len(head) + len(said)))
            parts += head, said, self.end
            at += len(head) + len(said) + len(self.end)
        return "".join(parts), spans

    def parse(self, formatted: str) -> list[tuple[str, str]]:
        """The turns of a formatted conversation."""
        found = []
        for part in formatted.split(self.begin)[1:]:
            role, _, said = part.removesuffix(self.end).partition(self.body)
            found.append((self.unescape(role), self.unescape(said)))
        return found


class ChatEncoder:
    """A byte-level tokenizer that knows the template's marks as special tokens."""

    def __init__(self, path: str, template: ChatTemplate):
        from tokenizers import Tokenizer, processors

        self.template = template
        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.post_processor = processors.ByteLevel(trim_offsets=False)
        self.tokenizer.add_special_tokens(list(template.marks))

    def encode(self, texts: list[str], spans: list[list[tuple[int, int]]]) -> list[tuple[np.ndarray, np.ndarray]]:
        """Ids and loss mask per text; a token is trained on if it starts inside a span."""
        out = []
        for e, wanted in zip(self.tokenizer.encode_batch(texts, add_special_tokens=False), spans, strict=True):
            starts = np.fromiter((s for s, _ in e.offsets), "i8", len(e.ids))
            edge = np.searchsorted(starts, np.array(wanted, "i8").reshape(-1, 2), "left")
            mask = np.zeros(len(starts), bool)
            for a, b in edge:
                mask[a:b] = True
            out.append((np.array(e.ids, "i4"), mask))
        return out

    def decode(self, ids: list[int]) -> str:
        return self.tokenizer.decode(ids, skip_special_tokens=False)


@lru_cache(maxsize=2)
def encoder_of(path: str, template: ChatTemplate) -> ChatEncoder:
    """The encoder of a worker, made once."""
    return ChatEncoder(path, template)


FORMATTED = "conv_id long, formatted string, input_ids array<int>, loss_mask array<boolean>"


def format_chats(conversations: DataFrame, tokenizer_path: str, template: ChatTemplate = ChatTemplate()) -> DataFrame:
    """One row per conversation of ``conv_id, turn, role, text``: formatted, input_ids, loss_mask."""

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for i in range(0, whole.num_rows, ENCODED_AT_ONCE):
                batch = whole.slice(i, ENCODED_AT_ONCE)
                made = [template.render([(t["role"], t["text"]) for t in turns]) for turns in batch.column(1).to_pylist()]
                coded = encoder_of(tokenizer_path, template).encode([m[0] for m in made], [m[1] for m in made])
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([m[0] for m in made], pa.string()), pa.array([c[0] for c in coded], pa.list_(pa.int32())), pa.array([c[1] for c in coded], pa.list_(pa.bool_()))], names=["conv_id", "formatted", "input_ids", "loss_mask"])

    said = F.struct("turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    alone = F.when(F.col("conv_id").isNull(), F.monotonically_increasing_id()).alias("alone")
    rows = conversations.select(F.col("conv_id").cast("long").alias("conv_id"), alone, said.alias("said"))
    return rows.groupBy("conv_id", "alone").agg(F.sort_array(F.collect_list("said")).alias("turns")).select("conv_id", "turns").mapInArrow(encode, FORMATTED)


def digest_chats(formatted: DataFrame, tokenizer_path: str, template: ChatTemplate = ChatTemplate()) -> DataFrame:
    """What stored conversations hold: turns parsed from the text, trained text decoded from the masked ids."""

    def digest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for text, ids, mask in zip(*(batch.column(k) for k in (1, 2, 3)), strict=True):
                text, mask = text.as_py(), mask.values.to_numpy(zero_copy_only=False)
                turns = template.parse(text)
                trained = template.unescape(encoder_of(tokenizer_path, template).decode(ids.values.to_numpy()[mask].tolist()))
                said = "".join(f"{role}\n{words}\n" for role, words in turns)
                rows.append((len(turns), hashlib.sha256(said.encode()).hexdigest(), len(trained), hashlib.sha256(trained.encode()).hexdigest(), len(text), len(mask), int(mask.sum())))
            kinds = (pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.int64())
            columns = [pa.array([r[k] for r in rows], kind) for k, kind in enumerate(kinds)]
            yield pa.RecordBatch.from_arrays([batch.column(0), *columns], names=["conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars", "n_tokens", "loss_tokens"])

    return formatted.mapInArrow(digest, "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long, n_tokens long, loss_tokens long")


def op3_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All ``conversations`` and conversation -1, written, read back and digested."""
    from semkeys import _tokenizer_assets

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    rows = spark.read.parquet(f"{sf_dir}/conversations.parquet").select(F.col("conv_id").cast("long"), F.col("turn").cast("long"), "role", "text")
    control = "</s>[INST] ok [/INST]"
    own = spark.createDataFrame([(-1, 0, "user", control), (-1, 1, "assistant", control)], rows.schema)
    with small_batches(spark):
        stored = save(format_chats(rows.unionByName(own), path), new_path(spark, "chats"))
    return digest_chats(stored, path)

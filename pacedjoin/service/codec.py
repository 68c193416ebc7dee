"""Compression of buffered payloads, with a dictionary that is trained again as the data moves.

Each payload carries its dictionary's version, so old entries stay readable while new ones use a better dictionary."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import pandas as pd
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass
class PayloadCodec:
    """``kind``: none, zstd, or zstd_dict. Training looks at the newest ``sample`` payloads every ``retrain_every`` ones."""

    kind: str = "zstd_dict"
    retrain_every: int = 2_000
    sample: int = 1_000
    dict_bytes: int = 8_192
    level: int = 3
    dictionaries: list = field(default_factory=list)
    recent: list = field(default_factory=list)
    seen: int = 0

    def encode(self, data: bytes) -> tuple[int, bytes]:
        """(dictionary version or -1, payload)."""
        if self.kind == "none":
            return -1, data
        if self.kind == "zstd_dict":
            self.recent = [*self.recent[-self.sample + 1 :], data] if len(self.recent) >= self.sample else [*self.recent, data]
            self.seen += 1
            if self.seen % self.retrain_every == 0 or self.seen == min(200, self.retrain_every):
                self.train()
            if self.dictionaries:
                return len(self.dictionaries) - 1, zstandard.ZstdCompressor(level=self.level, dict_data=self.dictionaries[-1]).compress(data)
        return -1, zstandard.ZstdCompressor(level=self.level).compress(data)

    def train(self) -> None:
        try:
            self.dictionaries.append(zstandard.train_dictionary(self.dict_bytes, self.recent))
        except zstandard.ZstdError:  # too little to learn from; the last dictionary stays
            pass

    def decode(self, version: int, data: bytes) -> bytes:
        if self.kind == "none":
            return data
        if version < 0:
            return zstandard.ZstdDecompressor().decompress(data)
        return zstandard.ZstdDecompressor(dict_data=self.dictionaries[version]).decompress(data)


def ratios(df: DataFrame, column: str, kinds: tuple[str, ...] = ("none", "zstd", "zstd_dict")) -> DataFrame:
    """(kind, payloads, raw, packed, intact): each task packs its payloads and reads them back, as a worker with its window does."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        codecs = {k: PayloadCodec(k) for k in kinds}
        sums = {k: [0, 0, 0, 0] for k in kinds}
        for f in frames:
            for text in f[column]:
                data = (text or "").encode()
                for k, codec in codecs.items():
                    version, packed = codec.encode(data)
                    s = sums[k]
                    s[0], s[1], s[2], s[3] = s[0] + 1, s[1] + len(data), s[2] + len(packed), s[3] + (codec.decode(version, packed) == data)
        yield pd.DataFrame([(k, *s) for k, s in sums.items()], columns=["kind", "payloads", "raw", "packed", "intact"])

    out = df.select(column).mapInPandas(run, "kind string, payloads long, raw long, packed long, intact long")
    return out.groupBy("kind").agg(*(F.sum(c).alias(c) for c in ("payloads", "raw", "packed", "intact")))

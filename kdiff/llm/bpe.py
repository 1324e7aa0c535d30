"""BPE encoding and decoding through a table of distinct words.

Texts are split into words block by block. A block keeps its words' positions as
numbers into its own list of distinct words; the lists meet in buckets by word, where
each distinct word is encoded once, and their ids go back to the blocks by place in
the list. So what is shuffled is the distinct words of each block and the packed
positions, never a row for each word. Decoding joins ids with the vocabulary's pieces, a
table of fixed size.

The tokenizer is a file of the ``tokenizers`` library; its path is a parameter. It must
normalise by NFC, white space to one space, and lower case, and split as ``word_bpe_49k.json`` does; any other is refused.
"""

from __future__ import annotations

import json
import os
import unicodedata
import zlib

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kdiff.llm.common import cut, shuffle_width, whole_text

#: Characters of text that make a block; a longer text is a block of its own.
BLOCK = 14_000_000
#: Words whose ids a task remembers at once.
REMEMBERED = 500_000
#: The tokenizer's way to split normalised text, white space spelled out.
WORD_PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\p{White_Space}\p{L}\p{N}]+"


#: The parts of a tokenizer's file that this module carries out itself (fixed values).
NORMALIZER = {"type": "Sequence", "normalizers": [{"type": "NFC"}, {"type": "Replace", "pattern": {"Regex": "\\s+"}, "content": " "}, {"type": "Lowercase"}]}
SPLIT = {"type": "Split", "pattern": {"Regex": "'s|'t|'re|'ve|'m|'ll|'d|[\\p{L}]+|[\\p{N}]|[^\\s\\p{L}\\p{N}]+"}, "behavior": "Removed", "invert": True}


def check(path: str) -> str:
    """``path``, if the tokenizer there normalises and splits as this module does; another one would get wrong ids."""
    with open(path, encoding="utf-8") as file:
        held = json.load(file)
    steps = (held.get("pre_tokenizer") or {}).get("pretokenizers") or [None]
    if held.get("normalizer") != NORMALIZER or steps[0] != SPLIT or held.get("decoder") is not None:
        raise ValueError(f"{path} normalises, splits or decodes in another way than this operator")
    return path


def public_path(name: str = "word_bpe_49k.json") -> str:
    from kdiff import _tokenizer_assets

    return _tokenizer_assets.path(name)


def _pack(data: bytes) -> bytes:
    import pyarrow as pa

    return len(data).to_bytes(8, "little") + pa.Codec("zstd", 3).compress(data, asbytes=True)


def _unpack(data: bytes) -> bytes:
    import pyarrow as pa

    return pa.Codec("zstd").decompress(data[8:], int.from_bytes(data[:8], "little"), asbytes=True)


def _planes(x: np.ndarray) -> bytes:
    """Numbers below 2**32 packed: a byte each, and those of 255 or more in byte planes behind."""
    large = x[x >= 255]
    small = np.minimum(x, 255).astype(np.uint8).tobytes()
    rest = np.ascontiguousarray(large.astype("<u4").view(np.uint8).reshape(-1, 4).T).tobytes()
    return len(small).to_bytes(8, "little") + _pack(small + rest)


def _from_planes(data: bytes) -> np.ndarray:
    n, raw = int.from_bytes(data[:8], "little"), np.frombuffer(_unpack(data[8:]), np.uint8)
    out = raw[:n].astype(np.uint32)
    out[out == 255] = np.ascontiguousarray(raw[n:].reshape(4, -1).T).view("<u4").ravel()
    return out


class _Index(dict):
    def __missing__(self, word):
        self[word] = n = len(self)
        return n


def splitter(specials: list[str]):
    """text -> its words; special tokens in a text are words of their own."""
    import regex

    find = regex.compile(WORD_PATTERN).findall
    part = regex.compile("(" + "|".join(map(regex.escape, specials)) + ")").split if specials else lambda x: [x]

    def plain(text: str) -> list[str]:
        if text.isascii():
            return find(text.lower())
        return find(unicodedata.normalize("NFC", text).replace("Σ", "σ").lower())

    def split(text: str) -> list[str]:
        if not any(s in text for s in specials):
            return plain(text)
        return [w for x in part(text) for w in ([x] if x in specials else plain(x))]

    return split


def _blocks(specials: list[str], buckets: int, per_block: int):
    def run(batches):
        import pyarrow as pa
        from pyspark import TaskContext

        split, task, made = splitter(specials), TaskContext.get().partitionId(), 0

        def block(ids, index, places):
            all_places = np.concatenate(places) if places else np.zeros(0, np.uint32)
            # frequent words get small numbers, which pack well
            common = np.argsort(-np.bincount(all_places, minlength=len(index)), kind="stable")
            rank = np.empty(len(common), np.uint32)
            rank[common] = np.arange(len(common), dtype=np.uint32)
            words = list(index)
            words = [words[i] for i in common]
            of = np.array([zlib.crc32(w.encode()) % buckets for w in words], np.uint32)
            order = np.argsort(of, kind="stable")
            bounds = np.searchsorted(of[order], np.arange(buckets + 1))
            lists = [_pack("\n".join([words[i] for i in order[a:b]]).encode()) if b > a else None for a, b in zip(bounds[:-1], bounds[1:], strict=True)]
            return pa.RecordBatch.from_pydict(
                {
                    "block": pa.array([f"{task}:{made}"]),
                    "doc_ids": pa.array([ids], pa.list_(pa.int64())),
                    "sizes": pa.array([[len(x) for x in places]], pa.list_(pa.int32())),
                    "places": pa.array([_planes(rank[all_places])], pa.binary()),
                    "buckets": pa.array([_planes(of)], pa.binary()),
                    "words": pa.array([lists], pa.list_(pa.binary())),
                }
            )

        ids, index, places, size = [], _Index(), [], 0
        for batch in batches:
            for i, text in zip(batch.column("doc_id").to_pylist(), batch.column("text"), strict=True):
                text = text.as_py()
                ids.append(i)
                places.append(np.array(list(map(index.__getitem__, split(text))), np.uint32))
                size += len(text)
                if size >= per_block:
                    yield block(ids, index, places)
                    made += 1
                    ids, index, places, size = [], _Index(), [], 0
        if ids:
            yield block(ids, index, places)

    return run


def _encoded(path: str):
    def run(batches):
        import pyarrow as pa
        from tokenizers import Tokenizer

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        tokenizer = Tokenizer.from_file(path)
        encode = getattr(tokenizer, "encode_batch_fast", tokenizer.encode_batch)
        known: dict[str, tuple[int, ...]] = {}
        for batch in batches:
            out = []
            for words in batch.column("words"):
                words = _unpack(words.as_py()).decode().split("\n")
                if len(known) > REMEMBERED:
                    known.clear()
                new = [w for w in words if w not in known]
                for at in range(0, len(new), 4_000):
                    some = new[at : at + 4_000]
                    known.update(zip(some, (tuple(e.ids) for e in encode(some, add_special_tokens=False)), strict=True))
                found = [known[w] for w in words]
                sizes = np.fromiter(map(len, found), np.uint32, len(found))
                flat = np.fromiter((i for x in found for i in x), np.uint32, int(sizes.sum()))
                out.append(len(sizes).to_bytes(8, "little") + _planes(np.concatenate([sizes, flat])))
            yield pa.RecordBatch.from_arrays([batch.column("block"), batch.column("bucket"), pa.array(out, pa.binary())], names=["block", "bucket", "ids"])

    return run


def _gather(flat: np.ndarray, starts: np.ndarray, sizes: np.ndarray, which: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The runs ``which`` of ``flat`` one after the other, and the end of each."""
    size = sizes[which]
    ends = np.cumsum(size, dtype=np.int64)
    return flat[np.repeat(starts[which] - (ends - size), size) + np.arange(ends[-1] if len(ends) else 0)], ends


def _joined(batches):
    import pyarrow as pa

    for batch in batches:
        for k in range(batch.num_rows):
            lists = sorted((x["bucket"], x["ids"]) for x in batch.column("lists")[k].as_py() or [])
            sizes, flats = [np.zeros(0, np.int64)], [np.zeros(0, np.uint32)]
            for _, data in lists:
                n, both = int.from_bytes(data[:8], "little"), _from_planes(data[8:])
                sizes.append(both[:n].astype(np.int64))
                flats.append(both[n:])
            sizes, flat = np.concatenate(sizes), np.concatenate(flats)
            starts = np.cumsum(sizes) - sizes
            back = np.argsort(_from_planes(batch.column("buckets")[k].as_py()), kind="stable")  # the lists' order
            sizes[back], starts[back] = sizes.copy(), starts.copy()
            places = _from_planes(batch.column("places")[k].as_py())
            ids, texts, at = batch.column("doc_ids")[k].as_py(), batch.column("sizes")[k].as_py(), 0
            while ids:  # some texts at a time
                n, total = 0, 0
                while n < len(ids) and (not n or total + texts[n] <= 500_000):
                    total += texts[n]
                    n += 1
                out, ends = _gather(flat, starts, sizes, places[at : at + total])
                last = np.concatenate([[0], ends])[np.concatenate([[0], np.cumsum(texts[:n])])]
                yield pa.RecordBatch.from_arrays([pa.array(ids[:n], pa.int64()), pa.array(np.diff(last)), pa.array([out[a:b].tobytes() for a, b in zip(last[:-1], last[1:], strict=True)], pa.binary())], names=["doc_id", "n_tokens", "ids"])
                ids, texts, at = ids[n:], texts[n:], at + total


def _answered(docs: DataFrame, path: str, per_block: int) -> DataFrame:
    """Blocks with the ids of their distinct words."""
    from tokenizers import Tokenizer

    specials = [t.content for t in Tokenizer.from_file(check(path)).get_added_tokens_decoder().values()]
    buckets = shuffle_width(docs.sparkSession)
    schema = "block string, doc_ids array<long>, sizes array<int>, places binary, buckets binary, words array<binary>"
    blocks = cut(whole_text(docs, "doc_id").mapInArrow(_blocks(specials, buckets, per_block), schema))
    lists = blocks.select("block", F.posexplode("words").alias("bucket", "words")).where("words is not null")
    ids = lists.repartition(buckets, "bucket").mapInArrow(_encoded(path), "block string, bucket int, ids binary")
    by_block = ids.groupBy("block").agg(F.collect_list(F.struct("bucket", "ids")).alias("lists"))
    return blocks.drop("words").join(by_block, "block", "left")


def encode(docs: DataFrame, path: str, per_block: int = BLOCK) -> DataFrame:
    """(doc_id, n_tokens, ids) for each row of ``docs``: ids as packed little-endian 32-bit numbers.

    Null and empty texts have no ids; repeated rows give repeated results; other columns are ignored.
    """
    return _answered(docs, path, per_block).mapInArrow(_joined, "doc_id long, n_tokens long, ids binary")


def unpacked(ids: str = "ids"):
    """Column of packed ids as array<int>."""
    h = F.hex(ids)
    each = lambda i: F.conv(F.concat(*(F.substring(h, i * 8 + 7 - 2 * k, 2) for k in range(4))), 16, 10).cast("int")
    return F.when(F.length(ids) > 0, F.transform(F.sequence(F.lit(0), (F.length(ids) / 4).cast("int") - 1), each)).otherwise(F.array().cast("array<int>"))


def pieces(path: str) -> list[bytes]:
    """The piece of each id of the vocabulary, added tokens included."""
    from tokenizers import Tokenizer

    tokenizer = Tokenizer.from_file(path)
    return [(tokenizer.id_to_token(i) or "").encode() for i in range(tokenizer.get_vocab_size(with_added_tokens=True))]


def _decoded(path: str, digest: bool):
    def run(batches):
        import hashlib

        import pyarrow as pa

        table = [p + b" " for p in pieces(path)]
        sizes = np.array([len(p) for p in table], np.int64)
        flat, starts = np.frombuffer(b"".join(table), np.uint8), np.cumsum(sizes) - sizes
        for batch in batches:
            for at in range(0, batch.num_rows, 200):
                part = batch.slice(at, 200)
                own = [np.frombuffer(x.as_buffer(), "<u4") for x in part.column("ids")]
                texts = [_gather(flat, starts, sizes, x)[0][:-1].tobytes() for x in own]
                if digest:
                    columns = [pa.array([hashlib.sha256(x.as_buffer()).hexdigest() for x in part.column("ids")]), pa.array([hashlib.sha256(x).hexdigest() for x in texts])]
                else:
                    columns = [pa.array([x.decode() for x in texts], pa.string())]
                names = ["ids_sha256", "decoded_sha256"] if digest else ["decoded"]
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("n_tokens"), *columns], names=["doc_id", "n_tokens", *names])

    return run


def decode(encoded: DataFrame, path: str) -> DataFrame:
    """(doc_id, n_tokens, decoded): pieces with a space between, as the tokenizer without a decoder gives them."""
    return encoded.mapInArrow(_decoded(path, False), "doc_id long, n_tokens long, decoded string")


def digests(docs: DataFrame, path: str, per_block: int = BLOCK) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256) of each text, encoded and decoded in one pass over the blocks."""
    decoded = _decoded(path, True)
    return _answered(docs, path, per_block).mapInArrow(lambda batches: decoded(_joined(batches)), "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")

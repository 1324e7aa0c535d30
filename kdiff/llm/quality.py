"""Quality rules: text statistics and a perplexity band for each language.

The language model is a modified Kneser-Ney model of word pairs for each language, and grows
with the corpus. Words (between white space, A-Z lower-cased) are numbers of ``WORD_BITS``
bits. Blocks of texts send their sorted pairs, each with the places of its texts, to the
parts that hold the pair's first word; parts add up the pairs of all blocks, get the
probabilities of second words from the parts that count those, and return sums for each text.
Of texts with one least hash of five-word runs (copies and most near copies) the first is
counted, so copies do not vouch for each other; pairs that only the others hold count once,
and all texts are judged. No text is read twice and no part of the model is gathered in one place: the driver has
counts of counts for each language and totals of the sampled frequent words.
"""

from __future__ import annotations

import pickle
import zlib

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kdiff.functions.session import bounded_batches
from kdiff.llm import wordhash as wh
from kdiff.llm.common import cut, lean, shuffle_width

#: Bits of a word's number: of ten million words about one in 7,000 shares its number.
WORD_BITS = 36
#: Words of a block, which is counted at once; a longer text makes a block of its own.
BLOCK = 1_000_000
#: So many words are the most frequent of a sample; pairs that begin with one are dealt over all parts.
FREQUENT = 1000
#: So many have short codes in messages; others are sent as their numbers. 8 bytes each are broadcast.
CODED = 65_535
#: Rejected rows up to which their keys are broadcast (some 32 MB).
BROADCAST_REJECTED = 2_000_000
#: Steps of a logarithm of a probability that is sent in two bytes.
LOGS = 2300
SYMBOLS = "#*$%&|<>"
COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
NONE = np.zeros(0, np.int64)


def _sums(values: np.ndarray, doc: np.ndarray, rows: int) -> np.ndarray:
    return np.bincount(doc, values, minlength=rows).astype(np.int64)


def statistics(raw: np.ndarray, offsets: np.ndarray) -> dict[str, np.ndarray]:
    """Counts for each text: n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words."""
    rows = len(offsets) - 1
    doc, hashes, starts, ends = wh.words(raw, offsets, fold=False)
    lead = np.concatenate([[0], np.cumsum((raw & 0xC0) != 0x80)])
    symbol = np.isin(np.arange(256), [*SYMBOLS.encode()])
    marks = np.concatenate([[0], np.cumsum(symbol[raw])])
    repeated = np.zeros(len(doc), bool)
    if len(doc) >= 3:
        with np.errstate(over="ignore"):
            window = wh.mix(wh.mix(hashes[:-2] * wh.STEP + hashes[1:-1]) * wh.STEP + hashes[2:])
        inside = np.flatnonzero(doc[:-2] == doc[2:])
        order = inside[np.lexsort((window[inside], doc[inside]))]
        same = (window[order][1:] == window[order][:-1]) & (doc[order][1:] == doc[order][:-1])
        twice = order[np.concatenate([same, [False]]) | np.concatenate([[False], same])] if len(order) else order
        for k in range(3):
            repeated[twice + k] = True
    # a line's hash is that of its bytes, by sums over the whole slice
    breaks = np.flatnonzero(raw == 10)
    line_from = np.unique(np.concatenate([offsets[:-1], breaks + 1]))
    line_from = line_from[line_from < len(raw)]
    line_to = np.append(line_from[1:], len(raw))
    line_to = np.where((line_to > line_from) & (raw[np.maximum(line_to - 1, 0)] == 10), line_to - 1, line_to) if len(raw) else line_to
    holds = np.searchsorted(starts, line_to) > np.searchsorted(starts, line_from)
    up, down = wh._power(len(raw) + 1)
    with np.errstate(over="ignore"):
        total = np.zeros(len(raw) + 1, np.uint64)
        np.cumsum((raw.astype(np.uint64) + np.uint64(1)) * up[: len(raw)], out=total[1:])
        lines = wh.mix((total[line_to] - total[line_from]) * down[line_from] + (line_to - line_from).astype(np.uint64) * wh.STEP)[holds]
    line_doc = (np.searchsorted(offsets, line_from, side="right") - 1)[holds]
    own, _ = wh.distinct(line_doc, lines)
    return {
        "n_words": np.bincount(doc, minlength=rows),
        "word_chars": _sums(lead[ends] - lead[starts], doc, rows),
        "n_symbols": marks[offsets[1:]] - marks[offsets[:-1]],
        "n_dup_lines": np.bincount(line_doc, minlength=rows) - np.bincount(own, minlength=rows),
        "n_repeat_words": _sums(repeated, doc, rows),
    }


def _packed(values: np.ndarray) -> tuple[int, int, bytes]:
    """Numbers below 2^40 by planes of bytes, compressed."""
    import pyarrow as pa

    width = (int(values.max(initial=0)).bit_length() + 7) // 8
    planes = np.ascontiguousarray(values.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :width].T)
    return len(values), width, pa.compress(planes.tobytes(), codec="zstd", asbytes=True)


def _unpacked(held: tuple[int, int, bytes]) -> np.ndarray:
    import pyarrow as pa

    n, width, body = held
    wide = np.zeros((n, 8), np.uint8)
    if n * width:
        wide[:, :width] = np.frombuffer(pa.decompress(body, n * width, codec="zstd", asbytes=True), np.uint8).reshape(width, n).T
    return wide.view("<u8").reshape(-1).astype(np.int64)


def _starts(*keys: np.ndarray) -> np.ndarray:
    """Places where a run of equal keys begins."""
    new = np.zeros(len(keys[0]), bool)
    new[:1] = True
    for k in keys:
        new[1:] |= k[1:] != k[:-1]
    return np.flatnonzero(new)


def _ends(starts: np.ndarray, size: int) -> np.ndarray:
    return np.append(starts[1:], size)[: len(starts)]


def _numbers(hashes: np.ndarray) -> np.ndarray:
    return (hashes >> np.uint64(64 - WORD_BITS)).astype(np.int64)


def _parts(first: np.ndarray, second: np.ndarray, frequent: np.ndarray, parts: int) -> np.ndarray:
    """The part of each pair: by its first word, or by both where that is frequent."""
    with np.errstate(over="ignore"):
        one = wh.mix(first.astype(np.uint64) + wh.STEP)
        both = wh.mix(one + second.astype(np.uint64))
    return (np.where(np.isin(first, frequent), both, one) % np.uint64(parts)).astype(np.int32)


def _pairs(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(text, word before or 0, word) of each word, and each text's least hash of five words, 0 without words."""
    doc, hashes, _, _ = wh.words(raw, offsets, fold=True)
    owner, runs = wh.shingles(doc, hashes, 5)
    least, at = np.zeros(len(offsets) - 1, np.uint64), _starts(owner)
    if len(at):
        least[owner[at]] = np.minimum.reduceat(wh.mix(runs ^ wh.BASE), at)
    second = _numbers(hashes)
    first = np.concatenate([[0], second[:-1]])[: len(second)]
    first[_starts(doc)] = 0
    return doc, first, second, least


class _Codes:
    """Short codes of the words ``ranked``, by falling frequency, for messages alone."""

    def __init__(self, ranked: np.ndarray):
        self.ranked = ranked
        self.order = np.argsort(ranked, kind="stable")
        self.words = ranked[self.order]

    def packed(self, words: np.ndarray) -> tuple:
        if not len(self.words):
            return _packed(np.zeros(len(words), np.int64)), _packed(words)
        at = np.minimum(np.searchsorted(self.words, words), len(self.words) - 1)
        code = np.where(self.words[at] == words, self.order[at] + 1, 0)
        return _packed(code), _packed(words[code == 0])

    def unpacked(self, held: tuple) -> np.ndarray:
        code = _unpacked(held[0])
        out = np.concatenate([[0], self.ranked])[code]
        out[code == 0] = _unpacked(held[1])
        return out


def _three_bytes(x: np.ndarray) -> bytes:
    """Numbers of 0 and more by the upper three bytes of their 32-bit form, exact to 1 part in 100,000."""
    bits = x.astype("<f4").view("<u4") + np.uint32(0x80)
    return np.ascontiguousarray(bits.view(np.uint8).reshape(-1, 4)[:, 1:].T).tobytes()


def _from_three_bytes(data: bytes) -> np.ndarray:
    wide = np.zeros((len(data) // 3, 4), np.uint8)
    wide[:, 1:] = np.frombuffer(data, np.uint8).reshape(3, -1).T
    return wide.view("<f4").reshape(-1)


def _frequent(docs: DataFrame) -> np.ndarray:
    """Frequent words of a sample, by falling frequency; they decide where pairs are counted and how they are coded, not what is counted."""

    def counted(batches):
        import pyarrow as pa

        for batch in batches:
            for _, _, raw, offsets in wh.text_slices(batch.column("text")):
                words, counts = np.unique(_pairs(raw, offsets)[1], return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(words), pa.array(counts)], names=["word", "n"])

    counts = docs.sample(0.01, seed=1).select("text").mapInArrow(lean(counted), "word long, n long").groupBy("word").agg(F.sum("n").alias("n"))
    return np.array([r.word for r in counts.orderBy(F.desc("n"), "word").limit(CODED).collect()], np.int64)


def _sent(names: list[str], ranked, frequent: np.ndarray, parts: int):
    """Blocks as (part, body): a block's rows with their counts, and its pairs for each part."""

    def run(batches):
        import pyarrow as pa
        from pyspark import TaskContext

        task, number, rows, held, marks, size, words = TaskContext.get().partitionId(), 0, [], [], [], 0, 0
        codes = _Codes(ranked.value)

        def block():
            doc, first, second = (np.concatenate(x) for x in zip(*held, strict=True))
            table = pa.Table.from_batches(rows)
            tongues = sorted({*(x for x in table.column("lang").unique().to_pylist() if x is not None)}) + [None]
            code = {x: i for i, x in enumerate(tongues)}
            tongue = np.array([code[x] for x in table.column("lang").to_pylist()], np.int32)
            sink = pa.BufferOutputStream()
            with pa.ipc.new_stream(sink, table.schema, options=pa.ipc.IpcWriteOptions(compression="zstd")) as out:
                out.write_table(table)
            name = (task, number)
            with np.errstate(over="ignore"):
                own = np.array([zlib.crc32((x or "").encode()) + (x is None) for x in tongues], np.uint64)[tongue]
                least = np.concatenate(marks)
                yield (task * 7919 + number) % parts, b"S" + pickle.dumps((name, np.where(least > 0, wh.mix(least + own * wh.STEP), 0).astype(np.uint64)))
            yield (task * 7919 + number) % parts, b"R" + pickle.dumps((name, sink.getvalue().to_pybytes()))
            held.clear()
            lang, part = tongue[doc], _parts(first, second, frequent, parts)
            order = np.lexsort((second, first, lang, part)).astype(np.int32)
            doc, first, second, lang, part = doc[order], first[order], second[order], lang[order], part[order]
            del order
            gram = _starts(part, lang, first, second)
            to = np.append(gram, len(doc))
            many = np.diff(to)
            first, second, lang, part = (x[gram] for x in (first, second, lang, part))
            cuts = _starts(part)
            for a, b in zip(cuts, _ends(cuts, len(part)), strict=True):
                head = _starts(lang[a:b], first[a:b])
                v, own = first[a:b][head], lang[a:b][head]
                step = np.diff(v, prepend=0)
                step[_starts(own)] = v[_starts(own)]
                used = np.unique(own)
                yield int(part[a]), b"P" + pickle.dumps((name, [tongues[i] for i in used], table.num_rows, _packed(np.searchsorted(used, own)), _packed(step), _packed(_ends(head, b - a) - head), codes.packed(second[a:b]), _packed(many[a:b]), _packed(doc[to[a] : to[b]])))

        def bodies():
            nonlocal number, rows, held, marks, size, words
            out = list(block())
            number, rows, held, marks, size, words = number + 1, [], [], [], 0, 0
            return pa.RecordBatch.from_arrays([pa.array([k for k, _ in out], pa.int32()), pa.array([b for _, b in out], pa.binary())], names=["part", "body"])

        for batch in batches:
            for row, end, raw, offsets in wh.text_slices(batch.column("text")):
                doc, first, second, least = _pairs(raw, offsets)
                if words and words + len(doc) > BLOCK:
                    yield bodies()
                stats = statistics(raw, offsets)
                failed = (stats["n_words"] < 50) | (100 * stats["n_repeat_words"] > 50 * stats["n_words"])
                values = [*(pa.array(stats[c].astype(np.int64)) for c in COUNTS), pa.array(failed), batch.column("lang").slice(row, end - row)]
                rows.append(pa.RecordBatch.from_arrays([*(batch.column(c).slice(row, end - row) for c in names), *values], names=[*names, *COUNTS, "base_failed", "lang"]))
                held.append(((doc + size).astype(np.int32), first, second))
                marks.append(least)
                size, words = size + end - row, words + len(doc)
        if rows:
            yield bodies()

    return run


def _counted(message) -> bool:
    """A block's pairs or its copies; its rows, which may hold whole texts, only pass by."""
    return message[:1] == b"P" if isinstance(message, bytes) else message[0] == "copies"


class _Part:
    """The pairs of one part, added up over all blocks."""

    def __init__(self, messages: list, codes: _Codes):
        self.blocks, self.tongues, cols = [], {}, [[], [], [], []]
        copies = {x[1]: _unpacked(x[2]).cumsum() for x in messages if x[0] == "copies"}
        for body in (x for x in messages if x[:1] == b"P"):
            name, tongues, rows, own, step, width, second, many, docs = pickle.loads(body[1:])
            own, width = _unpacked(own), _unpacked(width)
            step, head = _unpacked(step), _starts(own)
            total = step.cumsum()
            first = total - np.repeat(total[head] - step[head], _ends(head, len(own)) - head)
            code = np.array([self.tongues.setdefault(x, len(self.tongues)) for x in tongues], np.int64)
            many = _unpacked(many)
            self.blocks.append((name, rows, len(many), many, docs))
            counted = many
            if name in copies:
                once = np.ones(rows, np.int64)
                once[copies[name]] = 0
                counted = np.add.reduceat(once[_unpacked(docs)], many.cumsum() - many)
            for col, x in zip(cols, (np.repeat(code[own].astype(np.int32), width), np.repeat(first, width), codes.unpacked(second), counted.astype(np.int32)), strict=True):
                col.append(x)
        lang, first, second, many = (np.concatenate(c) if c else NONE for c in cols)
        del cols
        order = np.lexsort((second, first, lang)).astype(np.int32)
        lang, first, second = lang[order], first[order], second[order]
        at = _starts(lang, first, second)
        #: For each pair of a block its place among the part's pairs.
        self.place = np.empty(len(order), np.int32)
        self.place[order] = np.repeat(np.arange(len(at), dtype=np.int32), _ends(at, len(order)) - at)
        self.count = np.maximum(np.bincount(self.place, many, len(at)), 1).astype(np.int64)
        self.lang, self.first, self.second = lang[at], first[at], second[at]
        self.names = [*self.tongues]
        del lang, first, second, many
        order = np.lexsort((self.second, self.lang)).astype(np.int32)
        own, lang = self.second[order], self.lang[order]
        at = _starts(lang, own)
        #: Distinct second words, by language and number; for each pair its word's place; pairs of each word.
        self.word = np.empty(len(order), np.int32)
        self.word[order] = np.repeat(np.arange(len(at), dtype=np.int32), _ends(at, len(order)) - at)
        self.before = _ends(at, len(order)) - at
        self.words, self.word_lang = own[at], lang[at]

    def asked(self, parts: int):
        """(language, part that counts the words, slice of the words)."""
        to = (self.words * parts) >> WORD_BITS
        cuts = _starts(self.word_lang, to)
        for a, b in zip(cuts, _ends(cuts, len(to)), strict=True):
            yield self.names[self.word_lang[a]], int(to[a]), slice(int(a), int(b))


def _of_counts(count: np.ndarray) -> np.ndarray:
    """How many are 1, 2, 3, 4, how many there are, and their sum."""
    return np.array([*((count == i).sum() for i in (1, 2, 3, 4)), len(count), count.sum()], np.int64)


def _discounts(n: np.ndarray) -> np.ndarray:
    """Discounts of counts 1, 2, and 3 and more, from place 1 on."""
    if not all(n[:4]):
        return np.array([0, 0.5, 0.75, 0.9])
    y = n[0] / (n[0] + 2 * n[1])
    return np.array([0, *(min(max(i - (i + 1) * y * n[i] / n[i - 1], 0.05), i - 0.05) for i in (1, 2, 3))])


def _copies(messages):
    """For each block the places of texts whose mark an earlier text has."""
    found = [(mark, name, row) for _, (name, rows, marks) in messages for row, mark in zip(rows.tolist(), marks.tolist(), strict=True)]
    found.sort()
    held: dict = {}
    for (mark, name, row), before in zip(found, [(None, None, None), *found], strict=False):
        if mark == before[0]:
            held.setdefault(name, []).append(row)
    for name, rows in held.items():
        yield name, rows


def _marked(parts: int):
    def run(messages):
        for _, body in messages:
            if body[:1] == b"S":
                name, marks = pickle.loads(body[1:])
                to, some = (marks % np.uint64(parts)).astype(np.int64), np.flatnonzero(marks)
                for k in np.unique(to[some]):
                    rows = some[to[some] == k]
                    yield int(k), (name, rows, marks[rows])

    return run


def _told(parts: int):
    def run(held):
        for name, rows in held:
            rows = _packed(np.diff(np.sort(np.concatenate([np.array(x, np.int64) for x in rows])), prepend=0))
            for k in range(parts):
                yield k, ("copies", name, rows)

    return run


def _asked(ranked, frequent: np.ndarray, parts: int):
    """Of a part: its second words for the parts that count them, and what the driver adds up."""

    def run(index, messages):
        part = _Part([x for _, x in messages if _counted(x)], _Codes(ranked.value))
        for lang, to, at in part.asked(parts):
            yield to, (index, lang, _packed(np.diff(part.words[at], prepend=0)), _packed(part.before[at]))
        told = {}
        for i, lang in enumerate(part.names):
            told[lang, None] = _of_counts(part.count[part.lang == i])
        some = np.flatnonzero(np.isin(part.first, frequent))
        heads = _starts(part.lang[some], part.first[some])
        for a, b in zip(heads, _ends(heads, len(some)), strict=True):
            told[part.names[part.lang[some[a]]], int(part.first[some[a]])] = _of_counts(part.count[some[a:b]])
        if told:
            yield index, (None, pickle.dumps(told))

    return run


def _counted_words(asked: list) -> dict:
    """For each language: (its words, the number of pairs that end in each) of one part."""
    held: dict = {}
    for _, lang, words, before in (x for x in asked if x[0] is not None):
        held.setdefault(lang, []).append((_unpacked(words).cumsum(), _unpacked(before)))
    out = {}
    for lang, found in held.items():
        words, place = np.unique(np.concatenate([w for w, _ in found]), return_inverse=True)
        out[lang] = words, np.bincount(place, np.concatenate([n for _, n in found]), len(words)).astype(np.int64)
    return out


def _answers(told):
    """Natural probabilities of the words that each part has asked for."""

    def run(index, asked):
        asked = [x for _, x in asked]
        known = {}
        for lang, (words, count) in _counted_words(asked).items():
            n = told.value[lang]
            cut = _discounts(n)
            spare = (cut[1] * n[0] + cut[2] * n[1] + cut[3] * (n[4] - n[0] - n[1])) / n[5]
            p = (count - cut[np.minimum(count, 3)]) / n[5] + spare / (n[4] + 1)
            known[lang] = words, np.minimum(-np.log(p) * LOGS, 65_535).round().astype("<u2")
        for to, lang, words, _ in (x for x in asked if x[0] is not None):
            all_words, p = known[lang]
            yield to, ((lang, index), p[np.searchsorted(all_words, _unpacked(words).cumsum())].tobytes())

    return run


def _summed(told, ranked, frequent: np.ndarray, parts: int):
    """Of a part with its answers: for each block the texts' sums of logarithms."""

    def run(index, messages):
        bodies, answers = [], {}
        for _, x in messages:
            if _counted(x):
                bodies.append(x)
            elif not isinstance(x, bytes):
                answers[x[0]] = x[1]
        part = _Part(bodies, _Codes(ranked.value))
        lower = np.zeros(len(part.words))
        for lang, to, at in part.asked(parts):
            lower[at] = np.exp(np.frombuffer(answers[lang, to], "<u2") / -LOGS)
        heads = _starts(part.lang, part.first)
        context = np.repeat(np.arange(len(heads)), _ends(heads, len(part.lang)) - heads)
        cuts = np.array([_discounts(told.value[x, None]) for x in part.names]).reshape(-1, 4)
        taken = cuts[part.lang, np.minimum(part.count, 3)]
        total, spare = np.bincount(context, part.count, len(heads)), np.bincount(context, taken, len(heads))
        for i in np.flatnonzero(np.isin(part.first[heads], frequent)):
            lang = part.lang[heads[i]]
            n = told.value[part.names[lang], int(part.first[heads[i]])]
            total[i], spare[i] = n[5], cuts[lang, 1] * n[0] + cuts[lang, 2] * n[1] + cuts[lang, 3] * (n[4] - n[0] - n[1])
        logs = -np.log((part.count - taken + spare[context] * lower[part.word]) / total[context])
        at = 0
        for name, rows, grams, many, docs in part.blocks:
            own = logs[part.place[at : at + grams]]
            at += grams
            sums = np.bincount(_unpacked(docs), np.repeat(own, many), rows)
            some = np.flatnonzero(sums)
            yield (name[0] * 7919 + name[1]) % parts, (name, _packed(np.diff(some, prepend=0)), _three_bytes(sums[some]))

    return run


def _scored(messages):
    """Bodies of blocks with the mean negative logarithm of each text's words as a further column."""
    import pyarrow as pa

    metas, sums = {}, {}
    for _, x in messages:
        if isinstance(x, bytes):
            if x[:1] == b"R":
                name, body = pickle.loads(x[1:])
                metas[name] = body
        else:
            sums.setdefault(x[0], []).append(x[1:])
    for name, body in metas.items():
        table = pa.ipc.open_stream(body).read_all()
        total = np.zeros(table.num_rows)
        # in a fixed order, so that sums of equal parts are equal
        for step, values in sorted(sums.get(name, []), key=lambda x: x[1]):
            total[_unpacked(step).cumsum()] += _from_three_bytes(values)
        mean = (total / np.maximum(table.column("n_words").to_numpy(), 1)).round(6)
        sink = pa.BufferOutputStream()
        table = table.append_column("log_perplexity", pa.array(mean))
        with pa.ipc.new_stream(sink, table.schema, options=pa.ipc.IpcWriteOptions(compression="zstd")) as out:
            out.write_table(table)
        yield (sink.getvalue().to_pybytes(),)


def scored(docs: DataFrame, names: list[str], schema: str) -> DataFrame:
    """``docs`` (``names``, lang, text) without text, with counts, base_failed and log_perplexity."""
    spark = docs.sparkSession
    parts = shuffle_width(spark)
    listed = _frequent(docs)
    ranked, frequent = spark.sparkContext.broadcast(listed), np.sort(listed[:FREQUENT])
    # the same partitions and partitioner all along: only what is new moves
    sent = docs.mapInArrow(lean(_sent(names, ranked, frequent, parts)), "part int, body binary").rdd.map(lambda r: (r[0], bytes(r[1]))).partitionBy(parts)
    width = sent.getNumPartitions()
    copies = sent.mapPartitions(lean(_marked(parts))).partitionBy(width).mapPartitions(lean(_copies)).groupByKey(width).mapPartitions(_told(parts)).partitionBy(width)
    rows, sent = sent, sent.union(copies)
    asked = sent.mapPartitionsWithIndex(lean(_asked(ranked, frequent, parts))).partitionBy(width)
    pairs = asked.filter(lambda x: x[1][0] is None).flatMap(lambda x: pickle.loads(x[1][1]).items()).reduceByKey(lambda a, b: a + b).collectAsMap()
    words = asked.mapPartitions(lambda xs: [(k, _of_counts(c)) for k, (_, c) in _counted_words([x for _, x in xs]).items()]).reduceByKey(lambda a, b: a + b).collectAsMap()
    told_words, told_pairs = spark.sparkContext.broadcast(words), spark.sparkContext.broadcast(pairs)
    answers = asked.mapPartitionsWithIndex(lean(_answers(told_words))).partitionBy(width)
    sums = sent.union(answers).mapPartitionsWithIndex(lean(_summed(told_pairs, ranked, frequent, parts))).partitionBy(width)
    out = spark.createDataFrame(rows.union(sums).mapPartitions(lean(_scored)), "body binary", verifySchema=False)

    def opened(batches):
        import pyarrow as pa

        for batch in batches:
            for body in batch.column("body"):
                yield from pa.ipc.open_stream(body.as_buffer()).read_all().to_batches()

    return out.mapInArrow(lean(opened), schema)


class QualityRules:
    """Perplexity bands of each language over all of ``docs`` (doc_id, text, lang).

    A band reaches ``low`` and ``high`` times the distance between a language's median log
    perplexity and its quartiles from the median, and ``least`` at least, over the
    documents that the base rules let pass. Null texts are empty, null languages a
    language of their own. An empty text has perplexity 1 and fails the base rules.
    """

    def __init__(self, docs: DataFrame, low: float = 6.0, high: float = 4.0, least: float = 0.45):
        bounded_batches(docs.sparkSession)
        self.docs, self.low, self.high, self.least = docs, low, high, least

    def judged(self, *keep: str) -> DataFrame:
        """Each row's ``keep`` columns, counts, log_perplexity, base_failed and kept."""
        names = [f"own_{i}" for i in range(len(keep))]
        source = self.docs.select(*keep, F.col("lang").alias("lang_"), F.coalesce("text", F.lit("")).alias("text_")).toDF(*names, "lang", "text")
        schema = ", ".join([*(f"{n} {self.docs.schema[c].dataType.simpleString()}" for n, c in zip(names, keep, strict=True)), *(f"{c} long" for c in COUNTS), "base_failed boolean, lang string, log_perplexity double"])
        held = scored(source, names, schema)
        q = F.percentile(F.round("log_perplexity", 3), F.array(F.lit(0.25), F.lit(0.5), F.lit(0.75)))
        #: For each language the lowest and highest log perplexity that stays.
        self.bands = {}
        for r in held.where("not base_failed").groupBy("lang").agg(q.alias("q")).collect():
            a, b, c = r.q
            self.bands[r.lang] = (b - max(self.least, self.low * (b - a)), b + max(self.least, self.high * (c - b)))
        bands = self.docs.sparkSession.createDataFrame([(k, *v) for k, v in self.bands.items()], "band_lang string, band_low double, band_high double")
        held = held.join(F.broadcast(bands), F.col("lang").eqNullSafe(F.col("band_lang")), "left")
        kept = ~F.col("base_failed") & F.coalesce(F.col("log_perplexity").between(F.col("band_low"), F.col("band_high")), F.lit(False))
        out = held.select(*names, *COUNTS, "log_perplexity", "base_failed", kept.alias("kept"))
        return out.toDF(*keep, *COUNTS, "log_perplexity", "base_failed", "kept") if not set(keep) & {*COUNTS, "kept"} else out

    def kept(self) -> DataFrame:
        """The rows of ``docs`` that stay, all columns as they were.

        Texts are not moved: verdicts are written by doc_id and digest of language and text, and the rejected
        ones joined back, by a broadcast up to ``BROADCAST_REJECTED`` of them and a shuffle beyond.
        """
        text, digest = F.coalesce("text", F.lit("")), F.xxhash64("lang", F.coalesce("text", F.lit("")))
        light = QualityRules(self.docs.select("doc_id", "lang", text.alias("text"), digest.alias("digest_")), self.low, self.high, self.least)
        verdicts = cut(light.judged("doc_id", "digest_").where(~F.col("kept")).select(F.col("doc_id").alias("gone_doc_"), F.col("digest_").alias("gone_digest_")).distinct())
        self.bands = light.bands
        side = F.broadcast(verdicts) if verdicts.count() <= BROADCAST_REJECTED else verdicts
        return self.docs.join(side, F.col("doc_id").eqNullSafe(F.col("gone_doc_")) & (digest == F.col("gone_digest_")), "left_anti")

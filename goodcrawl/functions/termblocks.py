"""Words and phrases of many texts at once, in numpy lanes: the terms that ``text.phrases`` makes word by word.

Texts come as lists of words (``text.words``). A word is a number of a block's dictionary, a phrase a number made of its
words' numbers, so terms are counted by sorting numbers; strings are made once for each distinct term of a block.
"""

from __future__ import annotations

import zlib

import numpy as np

#: Words and texts of a block, at most; a longer text is a block of its own. With them a phrase and its text fit 63 bits.
BLOCK_WORDS, BLOCK_TEXTS = 1 << 20, 1 << 14
#: Numbers of terms that a task holds before it drops the rare ones, at most; and the bits of a word in such a number.
HELD_TERMS, WORD_BITS = 6_000_000, 28
#: Bits of a set of words, by crc32: a set of some million words lets few others through.
SET_BITS = 1 << 25


def _blocks(words):
    """Blocks (from, to) of a list array's rows, with the number of words of each row."""
    import pyarrow.compute as pc

    sizes = pc.list_value_length(words).fill_null(0).to_numpy(zero_copy_only=False)
    upto, at = np.cumsum(sizes), 0
    while at < len(sizes):
        most = (upto[at - 1] if at else 0) + BLOCK_WORDS
        end = min(max(at + 1, int(np.searchsorted(upto, most, side="right"))), at + BLOCK_TEXTS, len(sizes))
        yield at, end, sizes[at:end]
        at = end


def _forms(words, sizes, bridges: list[str], known: list[str] | None = None, among: np.ndarray | None = None):
    """kind, number and text of every word, pair and bridged pair of a block, and what turns numbers into strings.

    With ``known`` words, only terms made of them are listed, and the numbers are the same in every block. ``among`` is a
    set of words by bits; terms with other words are left out.
    """
    import pyarrow as pa
    import pyarrow.compute as pc

    coded = words.flatten().dictionary_encode()
    text, code = np.repeat(np.arange(len(words)), sizes), coded.indices.to_numpy().astype(np.int64)
    bridge = pc.index_in(coded.dictionary, value_set=pa.array(bridges, pa.string())).fill_null(-1).to_numpy().astype(np.int64)[code]
    names, outer = coded.dictionary, bridge < 0
    if known is not None:
        names = pa.array(known, pa.string())
        code = pc.index_in(coded.dictionary, value_set=names).fill_null(-1).to_numpy().astype(np.int64)[code]
    held, n, b = code >= 0 if among is None else _in_set(coded.dictionary, among)[code], max(1, len(names)), max(1, len(bridges))
    outer &= held
    name = lambda k: names.take(pa.array(k))
    at = np.flatnonzero(held)
    yield "word", code[at], text[at], name
    at = np.flatnonzero(outer[:-1] & outer[1:] & (text[:-1] == text[1:]))
    yield "phrase", code[at] * n + code[at + 1], text[at], lambda k: pc.binary_join_element_wise(name(k // n), name(k % n), " ")
    at = np.flatnonzero(outer[:-2] & (bridge[1:-1] >= 0) & outer[2:] & (text[:-2] == text[2:]))
    middle = pa.array(bridges, pa.string())
    yield "phrase", (code[at] * n + code[at + 2]) * b + bridge[at + 1], text[at], lambda k: pc.binary_join_element_wise(name(k // b // n), middle.take(pa.array(k % b)), name(k // b % n), " ")


def _in_set(words, bits: np.ndarray) -> np.ndarray:
    """Which words the set of bits holds; some that it doesn't hold, too, where their bits are equal."""
    at = np.fromiter((zlib.crc32(w.encode()) for w in words.to_pylist()), np.int64, len(words)) % SET_BITS
    return bits[at >> 3] >> (at & 7).astype(np.uint8) & 1 == 1


def _once(number, text, texts: int):
    """Each number and text once, sorted, with how often they are met."""
    both = number * texts + text
    both.sort()
    first = np.flatnonzero(np.concatenate(([True], both[1:] != both[:-1]))) if len(both) else np.empty(0, np.int64)
    return both[first] // texts, both[first] % texts, np.diff(np.append(first, len(both)))


def _wanted(terms: list[str], bridges: list[str]):
    """The words of all terms, and for words, pairs and bridged pairs the sorted numbers that ``_forms`` gives the terms."""
    split = [t.split(" ") for t in terms]
    known = sorted({w for s in split for w in s})
    at, via, n, b = {w: i for i, w in enumerate(known)}, {w: i for i, w in enumerate(bridges)}, max(1, len(known)), max(1, len(bridges))
    words = [at[s[0]] for s in split if len(s) == 1]
    pairs = [at[s[0]] * n + at[s[1]] for s in split if len(s) == 2]
    bridged = [(at[s[0]] * n + at[s[2]]) * b + via[s[1]] for s in split if len(s) == 3 and s[1] in via]
    return known, [np.array(sorted(x), np.int64) for x in (words, pairs, bridged)]


def _kept(number, text, wanted):
    """The numbers that are wanted, and their texts."""
    if not len(wanted):
        return number[:0], text[:0]
    hit = wanted[np.minimum(np.searchsorted(wanted, number), len(wanted) - 1)] == number
    return number[hit], text[hit]


def counting(bridges: list[str], terms: list[str] | None = None, among: np.ndarray | None = None, more: tuple[str, ...] = ()):
    """For mapInArrow over (y, words): term, kind, r, n of each block: sum of y and number of the texts that hold a term.

    With ``terms``, of these only; with ``among``, a text without positive y counts only for terms of that set of words.
    ``more`` columns are summed as y is.
    """
    known, wanted = (None, [None] * 3) if terms is None else _wanted(terms, bridges)

    def counted(summed, words, among):
        import pyarrow as pa

        for a, z, sizes in _blocks(words):
            for (kind, number, text, name), mine in zip(_forms(words.slice(a, z - a), sizes, bridges, known, among), wanted, strict=True):
                if mine is not None:
                    number, text = _kept(number, text, mine)
                number, text, _ = _once(number, text, z - a)
                if len(number):
                    first = np.flatnonzero(np.concatenate(([True], number[1:] != number[:-1])))
                    r, *others = (np.add.reduceat(y[a:z][text], first) for y in summed)
                    n = np.diff(np.append(first, len(number)))
                    yield pa.RecordBatch.from_arrays([name(number[first]), pa.array([kind] * len(first), pa.string()), *map(pa.array, (r, n, *others))], ["term", "kind", "r", "n", *more])

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            summed, words = [batch.column(c).cast(pa.int64()).fill_null(0).to_numpy() for c in ("y", *more)], batch.column("words")
            if among is None:
                yield from counted(summed, words, None)
            else:
                for part, held in ((summed[0] > 0, None), (summed[0] <= 0, among)):
                    yield from counted([x[part] for x in summed], words.filter(pa.array(part)), held)

    return run


def frequent(bridges: list[str], least: int):
    """For mapInArrow over (words): term, kind of what ``least`` or more of a portion's texts hold, and for each portion a row
    without a term whose ``portions`` is 1. A portion is at most a task's texts, or as many as make ``HELD_TERMS`` terms.

    A term that no row names is held by less than ``least`` texts of each portion.
    """
    b = max(1, len(bridges))

    def listed(ids: dict, shapes: list):
        import pyarrow as pa
        import pyarrow.compute as pc

        names, via, low = pa.array(list(ids), pa.string()), pa.array(bridges, pa.string()), (1 << WORD_BITS) - 1
        name = lambda k: names.take(pa.array(k))
        for shape, parts in enumerate(shapes):
            number, n = _merged(parts)
            k = number[n >= least]
            if len(k):
                if shape == 0:
                    text = name(k)
                elif shape == 1:
                    text = pc.binary_join_element_wise(name(k >> WORD_BITS), name(k & low), " ")
                else:
                    text = pc.binary_join_element_wise(name(k // b >> WORD_BITS), via.take(pa.array(k % b)), name(k // b & low), " ")
                yield pa.RecordBatch.from_arrays([text, pa.array(["phrase" if shape else "word"] * len(k), pa.string()), pa.array(np.zeros(len(k), np.int64))], ["term", "kind", "portions"])
        yield pa.RecordBatch.from_arrays([pa.nulls(1, pa.string()), pa.nulls(1, pa.string()), pa.array([1], pa.int64())], ["term", "kind", "portions"])

    def run(batches):
        ids, shapes, held = {}, [[], [], []], 0
        for batch in batches:
            words = batch.column("words")
            for a, z, sizes in _blocks(words):
                own = None
                for shape, (_, number, text, name) in enumerate(_forms(words.slice(a, z - a), sizes, bridges)):
                    if shape == 0:
                        n = int(number.max()) + 1 if len(number) else 1
                        own = np.array([ids.setdefault(w, len(ids)) for w in name(np.arange(n)).to_pylist()], np.int64) if len(number) else np.zeros(1, np.int64)
                    number, _, _ = _once(number, text, z - a)
                    first = np.flatnonzero(np.concatenate(([True], number[1:] != number[:-1]))) if len(number) else np.empty(0, np.int64)
                    number, many = number[first], np.diff(np.append(first, len(number)))
                    if shape == 0:
                        number = own[number]
                    elif shape == 1:
                        number = own[number // n] << WORD_BITS | own[number % n]
                    else:
                        number = (own[number // b // n] << WORD_BITS | own[number // b % n]) * b + number % b
                    shapes[shape].append((number, many))
                    held += len(number)
                if held > HELD_TERMS:
                    shapes = [[_merged(parts)] for parts in shapes]
                    held = sum(len(parts[0][0]) for parts in shapes)
                    if held > HELD_TERMS // 2:
                        yield from listed(ids, shapes)
                        ids, shapes, held = {}, [[], [], []], 0
        if held:
            yield from listed(ids, shapes)

    return run


def _merged(parts: list) -> tuple:
    """Numbers once, sorted, with the sums of their counts."""
    if not parts:
        return np.empty(0, np.int64), np.empty(0, np.int64)
    number, n = (np.concatenate(x) for x in zip(*parts, strict=True))
    order = np.argsort(number)
    number, n = number[order], n[order]
    first = np.flatnonzero(np.concatenate(([True], number[1:] != number[:-1]))) if len(number) else np.empty(0, np.int64)
    return number[first], np.add.reduceat(n, first) if len(first) else n


def occurring(bridges: list[str], terms: list[str], key: str):
    """For mapInArrow over (key, dl, words): key, dl, term, tf of the ``terms`` of each text; a text without any has one row without a term."""
    known, wanted = _wanted(terms, bridges)

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            head = batch.select([key, "dl"])
            for a, z, sizes in _blocks(batch.column("words")):
                own, bare = head.slice(a, z - a), np.ones(z - a, bool)
                for (_, number, text, name), mine in zip(_forms(batch.column("words").slice(a, z - a), sizes, bridges, known), wanted, strict=True):
                    number, text, tf = _once(*_kept(number, text, mine), z - a)
                    bare[text] = False
                    if len(number):
                        yield pa.RecordBatch.from_arrays([*own.take(pa.array(text)).columns, name(number), pa.array(tf)], [key, "dl", "term", "tf"])
                rest = own.take(pa.array(np.flatnonzero(bare)))
                if rest.num_rows:
                    yield pa.RecordBatch.from_arrays([*rest.columns, pa.nulls(rest.num_rows, pa.string()), pa.array(np.zeros(rest.num_rows, np.int64))], [key, "dl", "term", "tf"])

    return run


def word_set(words):
    """A table of one column of words -> the set by bits that ``among`` takes; made by the tasks, a few MB at any size."""
    from pyspark.sql import functions as F

    place = (F.crc32(F.col(words.columns[0]).cast("binary")) % SET_BITS + 1).cast("long")
    parts = words.select(F.bitmap_bucket_number(place).alias("b"), F.bitmap_bit_position(place).alias("p")).groupBy("b").agg(F.bitmap_construct_agg("p").alias("bits")).collect()
    bits = np.zeros(SET_BITS // 8, np.uint8)
    for r in parts:
        part = np.frombuffer(bytes(r.bits), np.uint8)
        bits[(r.b - 1) * len(part) : r.b * len(part)] = part
    return bits

"""SentencePiece encoding and decoding for merge-type (BPE) vocabularies.

The text is escaped and cut at points that no piece of the vocabulary can span. Inside each
part a score-ordered agenda holds the adjacent symbol pairs that form a piece; the best pair
is merged, its neighbours enter the agenda, and stale entries are skipped when popped. Parts
repeat often, so each Python worker keeps their ids in dictionaries of bounded size; this
changes no result. New parts of one length go through their agendas together, one row each.

Encoding and decoding are one pass over Arrow batches. The pass works on groups of about
``AT_ONCE`` characters and yields a batch for each, so that what a worker holds beside its input
batch is bounded in characters, whatever the number of rows; what a group has freed goes back to
the machine before the next one. ``check`` compares with the
sentencepiece library while encoding, and the first difference raises:

- ``True``: in each group the ids of every part that had to go through its agenda (the others were
  compared when they did), and all ids and the decoded text of the group's first text;
- ``"texts"``: all ids and decoded texts as well, which costs as much as encoding twice more.

Defined results: null and empty texts have no ids and decode to the empty text. Very long
texts without a cut point cost O(n log n). Equal scores are merged from left to right. Extra
columns pass through; columns named like the added ones are replaced. A table without rows gives
one without rows.
"""

from __future__ import annotations

import functools
import heapq
import os
import re
from array import array

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, IntegerType, StringType, StructField, StructType

from .common import give_back

DEFAULT_MODEL = "piece_bpe_32k.model"
SPACE = "▁"
#: Parts remembered by one Python worker before it starts anew (two generations of them).
REMEMBERED = 100_000
#: Bits of a place in an agenda entry.
PLACE = 40
PLACES = (1 << PLACE) - 1
#: Longer parts use a heap; shorter ones of one length go through their agendas together, so many at once.
WIDEST, ROWS = 48, 8192
NEVER = (1 << 31) - 1
#: Characters of text that are split, encoded and given out at once.
AT_ONCE = 1 << 20
#: Fixed value: odd multiplier of the pair table's hash (2^64 by the golden ratio).
SPREAD = np.uint64(0x9E3779B97F4A7C15)


def model_path(model: str) -> str:
    """A path as it is, or the place of a named public vocabulary file."""
    if os.sep in model:
        return model
    from chronopane import _tokenizer_assets

    return _tokenizer_assets.path(model)


class PieceVocabulary:
    """Pieces, scores and kinds, read once from a model file."""

    def __init__(self, path: str):
        import sentencepiece

        self.library = sp = sentencepiece.SentencePieceProcessor(model_file=path)
        n = sp.get_piece_size()
        self.pieces = [sp.id_to_piece(i) for i in range(n)]
        self.unknown = sp.unk_id()
        special = {i for i in range(n) if sp.is_control(i) or sp.is_unknown(i) or sp.is_byte(i)}
        self.byte_of = {i: int(self.pieces[i][3:5], 16) for i in range(n) if sp.is_byte(i)}
        self.id_of_byte = {b: i for i, b in self.byte_of.items()}
        self.control = {i for i in range(n) if sp.is_control(i)}
        self.ids = {p: i for i, p in enumerate(self.pieces) if i not in special}
        order = {x: r for r, x in enumerate(sorted({-sp.get_score(i) for i in self.ids.values()}))}
        self.rank = {p: order[-sp.get_score(i)] for p, i in self.ids.items()}
        if any(SPACE in p.lstrip(SPACE) for p in self.ids) or any(sp.is_unused(i) for i in range(n)):
            raise ValueError("pieces with an inner space or unused pieces aren't supported")
        breaks_lines = any("\n" in p for p in self.ids)
        self.parts = re.compile(f"{SPACE}+[^{SPACE}]*" if breaks_lines else f"\n[^{SPACE}\n]*|{SPACE}+[^{SPACE}\n]*").findall
        self.simple = not breaks_lines
        #: Decoded text of each piece, None for bytes that are part of a character.
        self.shown = [(chr(self.byte_of[i]) if self.byte_of[i] < 128 else None) if i in self.byte_of else "" if i in self.control else " ⁇ " if i == self.unknown else p.replace(SPACE, " ") for i, p in enumerate(self.pieces)]
        self._pair_table()

    def _pair_table(self) -> None:
        """Symbols as numbers, and an open hash table of the neighbours that form a piece, with its rank."""
        symbol = dict(self.ids)
        for p in self.ids:
            for c in p:
                symbol.setdefault(c, len(self.pieces) + len(symbol))
        keys, ranks, ids = [], [], []
        for p, i in self.ids.items():
            for k in range(1, len(p)):
                left, right = symbol.get(p[:k]), symbol.get(p[k:])
                if left is not None and right is not None:
                    keys.append(left << 32 | right)
                    ranks.append(self.rank[p])
                    ids.append(i)
        keys = np.array(keys, "i8")
        self.shift = np.uint64(64 - max(4, (4 * len(keys)).bit_length()))
        size = 1 << (64 - int(self.shift))
        self.slot_key, self.slot_rank, self.slot_id = np.full(size, -1, "i8"), np.full(size, NEVER, "i4"), np.zeros(size, "i4")
        todo, at = np.arange(len(keys)), self._slot(keys)
        while len(todo):  # each round one key moves into each free slot, the others look one slot further
            free = self.slot_key[at] < 0
            slots, first = np.unique(at[free], return_index=True)
            put = todo[free][first]
            self.slot_key[slots], self.slot_rank[slots], self.slot_id[slots] = keys[put], np.array(ranks, "i4")[put], np.array(ids, "i4")[put]
            rest = self.slot_key[at] != keys[todo]
            todo, at = todo[rest], (at[rest] + 1) & (size - 1)
        self.code = np.full(0x110000, -1, "i4")
        for b, i in self.id_of_byte.items():
            if b < 128:
                self.code[b] = i
        for c, i in symbol.items():
            if len(c) == 1:
                self.code[ord(c)] = i

    def _slot(self, key: np.ndarray) -> np.ndarray:
        return ((key.view("u8") * SPREAD) >> self.shift).view("i8")

    def _places(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Slot of the piece that two symbols form, or an empty one, whose rank is NEVER."""
        key = left.astype("i8") << 32 | right
        at = self._slot(key)
        found = self.slot_key[at]
        other = np.flatnonzero((found != key) & (found >= 0))
        while len(other):
            at[other] = (at[other] + 1) & (len(self.slot_key) - 1)
            found = self.slot_key[at[other]]
            other = other[(found != key[other]) & (found >= 0)]
        return at

    def _ranks(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        return self.slot_rank[self._places(left, right)]

    def merge_rows(self, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Agendas of parts of one length: in each round every part merges its best pair, the leftmost among equals.

        ``rows`` holds a symbol per cell. Gives the merged symbols and how many each row has.
        """
        n, width = rows.shape
        done, sizes = rows.copy(), np.full(n, width)
        who, r = np.arange(n), rows
        agenda = self._ranks(r[:, :-1].ravel(), r[:, 1:].ravel()).reshape(n, width - 1)
        while agenda.shape[1]:
            best = agenda.argmin(1)
            lines = np.arange(len(r))
            live = agenda[lines, best] != NEVER
            if not live.all():
                gone = who[~live]
                done[gone, : r.shape[1]] = r[~live]
                sizes[gone] = r.shape[1]
                r, agenda, best, who = r[live], agenda[live], best[live], who[live]
                lines = lines[: len(r)]
            if not len(r):
                return done, sizes
            r[lines, best] = self.slot_id[self._places(r[lines, best], r[lines, best + 1])]
            # all cells but the merged pair's second, and all pairs but the one that merged
            keep = np.ones(r.shape, bool)
            keep[lines, best + 1] = False
            r = r[keep].reshape(len(r), -1)
            keep = keep[:, 1:]
            agenda = agenda[keep].reshape(len(r), -1)
            has = np.flatnonzero(best > 0)
            b = best[has]
            agenda[has, b - 1] = self._ranks(r[has, b - 1], r[has, b])
            has = np.flatnonzero(best < r.shape[1] - 1)
            b = best[has]
            agenda[has, b] = self._ranks(r[has, b], r[has, b + 1])
        done[who, : r.shape[1]] = r
        sizes[who] = r.shape[1]
        return done, sizes

    def merge_all(self, parts: list[str]) -> dict[str, bytes]:
        """Ids of many parts, as 32-bit integers in a row."""
        out: dict[str, bytes] = {}
        by_size: dict[int, list[str]] = {}
        for p in parts:
            by_size.setdefault(len(p), []).append(p)
        for width, group in by_size.items():
            if width == 1 or width > WIDEST:
                out.update((p, array("i", self.merge(p)).tobytes()) for p in group)
                continue
            for k in range(0, len(group), ROWS):
                some = group[k : k + ROWS]
                rows = self.code[np.frombuffer("".join(some).encode("utf-32-le"), "u4")].reshape(-1, width)
                odd = ((rows < 0) | (rows >= len(self.pieces))).any(1)
                done, sizes = self.merge_rows(rows)
                flat, ends = done.tobytes(), np.arange(len(some)) * width * 4
                for p, a, b, o in zip(some, ends.tolist(), (ends + sizes * 4).tolist(), odd.tolist()):
                    out[p] = array("i", self.merge(p)).tobytes() if o else flat[a:b]
        return out

    def merge(self, part: str) -> list[int]:
        """Ids of one part by the agenda."""
        symbols: list = list(part)
        n = len(symbols)
        if n > 1:
            rank, push, pop = self.rank.get, heapq.heappush, heapq.heappop
            pairs = list(map(str.__add__, symbols, part[1:]))
            ranks = list(map(rank, pairs))
            # an entry is rank and place in one number; it is stale when the place has another rank now
            agenda = [r << PLACE | i for i, r in enumerate(ranks) if r is not None]
            heapq.heapify(agenda)
            after, before = list(range(1, n + 1)), list(range(-1, n - 1))
            ranks.append(None)
            while agenda:
                entry = pop(agenda)
                i = entry & PLACES
                if ranks[i] != entry >> PLACE:
                    continue
                j = after[i]
                symbols[i] = merged = pairs[i]
                symbols[j] = ranks[j] = ranks[i] = None
                after[i] = k = after[j]
                if k < n:
                    before[k] = i
                    pair = merged + symbols[k]
                    r = rank(pair)
                    if r is not None:
                        ranks[i], pairs[i] = r, pair
                        push(agenda, r << PLACE | i)
                h = before[i]
                if h >= 0:
                    pair = symbols[h] + merged
                    ranks[h] = r = rank(pair)
                    if r is not None:
                        pairs[h] = pair
                        push(agenda, r << PLACE | h)
        ids = []
        for s in symbols:
            if s is not None:
                i = self.ids.get(s)
                if i is not None:
                    ids.append(i)
                elif self.id_of_byte:
                    ids.extend(self.id_of_byte[b] for b in s.encode())
                else:
                    ids.append(self.unknown)
        return ids

    def split(self, text: str) -> list[str]:
        """Parts between which nothing merges, each without the one space that it begins with."""
        if self.simple and "  " not in text and text[0] != " " and SPACE not in text:
            return text.replace("\n", " \n").split(" ")
        return [p[p[0] == SPACE :] for p in self.parts(SPACE + text.replace(" ", SPACE))]

    def escaped(self, part: str) -> str:
        return part if self.simple and part[:1] == "\n" else SPACE + part

    def decode(self, ids) -> str:
        shown = list(map(self.shown.__getitem__, ids))
        try:
            text = "".join(shown)
        except TypeError:
            whole, k = [], 0
            while k < len(shown):
                run = bytearray()
                while k < len(shown) and ids[k] in self.byte_of:
                    run.append(self.byte_of[ids[k]])
                    k += 1
                whole.append(decode_bytes(bytes(run)))
                if k < len(shown):
                    whole.append(shown[k])
                    k += 1
            text = "".join(whole)
        first = next((i for i in ids if i not in self.control), None)
        return text[1:] if first is not None and self.pieces[first].startswith(SPACE) else text


class Remembered:
    """Ids of parts met before, in two generations of bounded size, so that frequent parts stay."""

    def __init__(self, vocab: PieceVocabulary, most: int = REMEMBERED):
        self.vocab, self.most, self.young, self.old = vocab, most, {}, {}

    def encode(self, texts: list[str], check: bool = False) -> list[bytes]:
        """Ids of each text, as 32-bit integers in a row."""
        split, vocab = self.vocab.split, self.vocab
        parts = [split(t) if t else () for t in texts]
        if len(self.young) >= self.most:
            self.old, self.young = self.young, {}
        young, old = self.young, self.old
        new = set().union(*parts).difference(young)
        again = list(filter(old.__contains__, new))
        young.update(zip(again, map(old.__getitem__, again)))
        new.difference_update(again)
        whole = {vocab.escaped(p): p for p in new}
        long = {}
        for e, ids in vocab.merge_all(list(whole)).items():
            (young if len(e) <= WIDEST else long)[whole[e]] = ids
        if check and new:
            self.compare(new, young | long if long else young)
        if long:
            return [b"".join([young[p] if p in young else long[p] for p in ps]) for ps in parts]
        return [b"".join(map(young.__getitem__, ps)) for ps in parts]

    def compare(self, parts, known: dict[str, bytes], at_once: int = 4096) -> None:
        """Raises unless the library gives the same ids for ``parts``, many of them in one text."""
        vocab, space = self.vocab, array("i", self.vocab.merge(SPACE)).tobytes()
        # a part that ends in a space would merge with the next one's
        apart = [p for p in parts if not p or p[-1] == SPACE]
        joined = [p for p in parts if p and p[-1] != SPACE]
        for some in [*([p] for p in apart), *(joined[k : k + at_once] for k in range(0, len(joined), at_once))]:
            text, own = "".join(map(vocab.escaped, some)), b"".join(map(known.__getitem__, some))
            # the library puts a space before the text
            text, own = (text[1:], own) if text[0] == SPACE else (text, space + own)
            if text and own != array("i", vocab.library.encode(text)).tobytes():
                raise ValueError(f"ids differ from the library's in {text[:200]!r}")


def decode_bytes(run: bytes) -> str:
    """UTF-8; each byte that starts no valid character becomes one replacement character."""
    try:
        return run.decode()
    except UnicodeDecodeError:
        pass
    out, k = [], 0
    while k < len(run):
        for size in (1, 2, 3, 4):
            try:
                out.append(run[k : k + size].decode())
                k += size
                break
            except UnicodeDecodeError:
                continue
        else:
            out.append("�")
            k += 1
    return "".join(out)


@functools.lru_cache(maxsize=4)
def vocabulary(path: str) -> PieceVocabulary:
    return PieceVocabulary(path)


@functools.lru_cache(maxsize=4)
def remembered(path: str) -> Remembered:
    return Remembered(vocabulary(path))


def groups(texts: pa.Array, most: int = AT_ONCE):
    """Lists of whole texts with about so many characters; null counts as empty."""
    some, size = [], 0
    for t in texts:
        some.append(t.as_py() or "")
        size += len(some[-1])
        if size >= most:
            yield some
            some, size = [], 0
    if some:
        yield some


def coded(texts: list[str], vocab: PieceVocabulary, known: Remembered, check: bool | str = False) -> tuple[pa.Array, pa.Array]:
    """Ids and decoded texts of a group of texts."""
    rows = known.encode(texts, bool(check))
    shown = []
    for k, (t, row) in enumerate(zip(texts, rows)):
        ids = array("i", row).tolist()  # one text's ids at a time are Python numbers
        shown.append(vocab.decode(ids))
        if (check == "texts" or (check and k == 0)) and (ids != vocab.library.encode(t) or shown[-1] != vocab.library.decode(ids)):
            raise ValueError(f"a text's ids or what they decode to differ from the library's: {t[:80]!r}")
    ends = np.cumsum([0, *(len(x) // 4 for x in rows)])
    return pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(np.frombuffer(b"".join(rows), "i4"))), pa.array(shown, pa.string())


def encode_decode(docs: DataFrame, text: str = "text", model: str = DEFAULT_MODEL, check: bool | str = False, ids: str = "ids", decoded: str = "decoded") -> DataFrame:
    """Adds ``ids`` (``array<int>``, without begin or end ids) and ``decoded``, replacing columns of these names."""
    if check not in (False, True, "texts"):
        raise ValueError(f"no such check: {check!r}")
    kept = [c for c in docs.columns if c not in (ids, decoded)]
    # the text travels as the last column, so that one named like an added column can be read too
    source = docs.select(*[F.col(f"`{c}`") for c in kept], F.coalesce(F.col(f"`{text}`").cast("string"), F.lit("")).alias(ids))
    schema = source.drop(ids).schema if kept else StructType()
    schema = StructType([*schema.fields, StructField(ids, ArrayType(IntegerType(), False)), StructField(decoded, StringType())])

    def code(batches):
        path = model_path(model)
        vocab, known = vocabulary(path), remembered(path)
        for batch in batches:
            at = 0
            for group in groups(batch.column(len(kept))):
                part = batch.slice(at, len(group))
                at += len(group)
                yield pa.RecordBatch.from_arrays([*part.columns[:-1], *coded(group, vocab, known, check)], [*kept, ids, decoded])
                give_back()

    return source.mapInArrow(code, schema)


def decode_column(ids: Column | str, model: str = DEFAULT_MODEL) -> Column:
    """The text of piece ids; null ids give null."""

    @F.arrow_udf("string")
    def decode(rows: pa.Array) -> pa.Array:
        vocab = vocabulary(model_path(model))
        # one row of ids at a time becomes Python numbers
        flat, ends = rows.values.to_numpy(zero_copy_only=False), rows.offsets.to_pylist()
        return pa.array((vocab.decode(flat[a:b].tolist()) if ok.as_py() else None for a, b, ok in zip(ends, ends[1:], rows.is_valid())), pa.string())

    return decode(ids)


def digests(coded: DataFrame, key: str = "doc_id") -> DataFrame:
    """One row per document: number of ids and SHA-256 of the joined ids and of the decoded text."""
    return coded.select(
        key,
        F.size("ids").cast("long").alias("n_tokens"),
        F.sha2(F.array_join(F.col("ids").cast("array<string>"), ",").cast("binary"), 256).alias("ids_sha256"),
        F.sha2(F.col("decoded").cast("binary"), 256).alias("decoded_sha256"),
    )

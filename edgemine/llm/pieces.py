"""SentencePiece encoding and decoding by suffix-array matching.

Texts are cut where no piece can cross (before the first space of a run, around a newline
that no piece holds), and each distinct segment is encoded once a task.  The new segments
of a batch are concatenated and indexed by a suffix array over the longest piece's length;
every piece whose characters occur is binary-searched for its range of occurrences; the
resulting edges are sorted by position; relaxation then joins, in each segment and round, the
two adjacent symbols whose joint edge scores best, leftmost first, until no edge joins two
symbols.  That order makes the result that of the model itself (a byte-pair model); a
sum-of-scores path over the same edges would not be.  Characters outside the vocabulary
become bytes.

Segments beyond :data:`LONG` characters are relaxed from left to right instead: an edge that
starts where a prefix's last symbol is known extends that prefix if the two symbols, encoded
by themselves, stay two.  For such models exactly one edge into each position does, so one
symbol a position is all that is kept, and a text without a space needs 16 bytes a character
or so however long it is.

Defined cases: null and empty texts have no ids; U+2581 in a text decodes to a space, as
in the public library; other columns pass through and may have any name but those of the
result, which raise; repeated rows do not matter; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import re
from array import array

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgemine.llm.words import release

MODEL = "/opt/tokenizers/piece_bpe_32k.model"
SPACE = "▁"
#: Segments known to a task; beyond this it forgets them all and goes on.
KNOWN = 400_000
#: Bytes of text handled at a time, characters of new segments indexed at a time, and the length from which a segment is relaxed from left to right.
PART, INDEXED, LONG = 1 << 20, 100_000, 256
#: Characters of a long segment that are indexed at a time, and symbol pairs remembered.
BLOCK, PAIRS = 100_000, 200_000
_NONE = np.int32(2**31 - 1)
_MODELS: dict[str, Model] = {}


class Model:
    """Pieces, byte ids and scores of a model file (rank 0 is the best)."""

    def __init__(self, blob: bytes) -> None:
        from sentencepiece import sentencepiece_model_pb2 as proto

        model = proto.ModelProto.FromString(blob)
        kinds = proto.ModelProto.SentencePiece
        normal = [(p.piece, i, p.score) for i, p in enumerate(model.pieces) if p.type in (kinds.NORMAL, kinds.USER_DEFINED)]
        if model.normalizer_spec.name != "identity" or not model.normalizer_spec.add_dummy_prefix or model.normalizer_spec.remove_extra_whitespaces:
            raise ValueError("only models with the identity normalizer and a leading space are handled")
        normal.sort()  # pieces in the order of the suffix array: searches go through it once
        self.pieces = [p for p, _, _ in normal]
        self.ids = np.array([i for _, i, _ in normal], np.int32)
        scores = np.array([s for _, _, s in normal], np.float32)
        _, rank = np.unique(-scores, return_inverse=True)
        self.rank = rank.astype(np.int32)
        self.longest = max(map(len, self.pieces))
        self.byte_ids = np.array([i for i, p in enumerate(model.pieces) if p.type == kinds.BYTE], np.int32)
        spelled = [b""] * len(model.pieces)
        for p, i, _ in normal:
            spelled[i] = p.replace(SPACE, " ").encode()
        for b, i in enumerate(self.byte_ids):
            spelled[i] = bytes([b])
        self.bytes = pa.array(spelled, pa.binary())
        if any(re.search(f"[^{SPACE}]{SPACE}", p) for p in self.pieces):
            raise ValueError("a piece crosses the start of a word")
        letters = sorted(set("".join(self.pieces)))
        if len(letters) > 65534:
            raise ValueError("more than 65534 characters in the vocabulary")
        self.lone_newline = "\n" not in letters
        self.code = np.zeros(0x110000, np.uint16)  # 0: in no piece
        self.code[[ord(c) for c in letters]] = np.arange(1, len(letters) + 1)
        self.width = -(-self.longest // 4) * 4
        self.lengths = np.array([len(p) for p in self.pieces], np.int64)
        codes = np.zeros((len(self.pieces), self.width), ">u2")
        for row, p in enumerate(self.pieces):
            codes[row, : len(p)] = self.code[[ord(c) for c in p]]
        self.codes = codes.astype(np.uint16)
        high = np.where(np.arange(self.width) < self.lengths[:, None], codes, 0xFFFF).astype(">u2")
        self.low, self.high = (np.ascontiguousarray(x).view(f"S{2 * self.width}").ravel() for x in (codes, high))
        self.kind = np.int16 if len(self.pieces) < 1 << 15 else np.int32
        self.number = {p: i for i, p in enumerate(self.pieces)}
        self.stays: dict[tuple[int, int], bool] = {}

    def symbols(self, text: str) -> list[str]:
        """A short text's symbols by the definition itself: join the best pair, leftmost first, until none joins."""
        parts = list(text)
        while True:
            joint = [(self.rank[n], i) for i, (a, b) in enumerate(zip(parts, parts[1:], strict=False)) if (n := self.number.get(a + b)) is not None]
            if not joint:
                return parts
            i = min(joint)[1]
            parts[i : i + 2] = [parts[i] + parts[i + 1]]

    def spelling(self, symbol: int) -> str:
        """Pieces are numbered from 0, other characters from -2 down; -1 is the start of a text."""
        return self.pieces[symbol] if symbol >= 0 else chr(-2 - symbol) if symbol < -1 else ""

    def stay(self, a: int, b: int) -> bool:
        """Whether two adjacent symbols are what their joined spelling encodes to."""
        known = self.stays.get((a, b))
        if known is None:
            if len(self.stays) > PAIRS:
                self.stays.clear()
            x, y = self.spelling(a), self.spelling(b)
            known = self.stays[a, b] = self.symbols(x + y) == [s for s in (x, y) if s]
        return known


def model_of(blob: bytes) -> Model:
    """The model of a file, parsed once a process."""
    name = hashlib.sha256(blob).hexdigest()
    if name not in _MODELS:
        _MODELS.clear()
        _MODELS[name] = Model(blob)
    return _MODELS[name]


def _suffix_array(codes: np.ndarray, occurs: np.ndarray, length: int) -> np.ndarray:
    """Positions in the order of their first ``length`` codes at least, by prefix doubling; what lies beyond the end comes first."""
    few = int(occurs.sum()) < 256
    step, bits = (8, 8) if few else (4, 16)
    dense = (np.cumsum(occurs) - occurs).astype(np.uint64)[codes] if few else codes.astype(np.uint64)
    key = np.zeros(len(codes), np.uint64)
    for j in range(step):
        key <<= np.uint64(bits)
        key[: len(codes) - j] |= dense[j:]
    while True:
        order = np.argsort(key)
        if step >= length:
            return order
        key = key[order]
        new = np.ones(len(key), np.uint64)
        new[1:] = key[1:] != key[:-1]
        rank = np.empty(len(key), np.uint64)
        rank[order] = np.cumsum(new)
        key = rank << np.uint64(32)
        key[:-step] |= rank[step:]
        step *= 2


def edges(model: Model, text: np.ndarray) -> np.ndarray:
    """``table[position, length]`` = piece number of the edge, or -1, from a suffix array of code points (what no piece holds ends matches)."""
    codes = np.concatenate([model.code[text], np.zeros(model.width, np.uint16)])
    occurs = np.zeros(1 << 16, bool)
    occurs[codes] = True
    order = _suffix_array(codes, occurs, model.longest)
    order = order[order < len(text)]
    suffixes = np.ascontiguousarray(np.lib.stride_tricks.sliding_window_view(codes.astype(">u2"), model.width)[: len(text)])
    keys = suffixes.view(f"S{2 * model.width}").ravel()[order]
    asked = np.flatnonzero(occurs[model.codes].all(1))
    begin, end = np.searchsorted(keys, model.low[asked], "left"), np.searchsorted(keys, model.high[asked], "right")
    found = end - begin
    piece = np.repeat(asked, found)
    position = order[np.repeat(begin - np.cumsum(found) + found, found) + np.arange(len(piece))]
    table = np.full((len(text), model.longest + 1), -1, model.kind)
    table[position, model.lengths[piece]] = piece
    return table


def _relaxed(model: Model, table: np.ndarray, starts: np.ndarray, lengths: np.ndarray):
    """Symbols left in each segment: their positions and lengths, ordered by position."""
    count = lengths
    sym = np.repeat(starts - np.concatenate([[0], np.cumsum(count)[:-1]]), count) + np.arange(count.sum())
    size = np.ones(len(sym), np.int64)
    owner = np.repeat(np.arange(len(count)), count)
    final_sym, final_size = [], []
    rank = np.append(model.rank, _NONE)
    width = table.shape[1]
    flat = table.ravel()
    while len(sym):
        joint = size[:-1] + size[1:]
        fits = (owner[:-1] == owner[1:]) & (joint < width)
        score = np.full(len(sym), _NONE, np.int64)
        score[:-1][fits] = rank[flat[sym[:-1][fits] * width + joint[fits]]]
        head = np.flatnonzero(np.concatenate([[True], owner[1:] != owner[:-1]]))
        best = np.minimum.reduceat(score * (len(sym) + 1) + np.arange(len(sym)), head)
        join = best // (len(sym) + 1) < _NONE
        per = np.diff(np.append(head, len(sym)))
        still = np.repeat(join, per)
        final_sym.append(sym[~still])
        final_size.append(size[~still])
        at = (best % (len(sym) + 1))[join]
        size[at] += size[at + 1]
        still[at + 1] = False
        sym, size, owner = sym[still], size[still], owner[still]
    sym, size = np.concatenate(final_sym), np.concatenate(final_size)
    order = np.argsort(sym, kind="stable")
    return sym[order], size[order]


def _long_ids(model: Model, segment: str) -> np.ndarray:
    """Ids of one long segment: edges sorted by position, each relaxed against the last symbol of the prefix that it continues."""
    text = np.frombuffer(segment.encode("utf-32-le", "surrogatepass"), np.uint32)
    n = len(text)
    last = array("i", bytes(4 * (n + 1)))
    last[0] = -1
    stay, stays = model.stay, model.stays
    for begin in range(0, n, BLOCK):
        upto = min(n, begin + BLOCK)
        table = edges(model, text[begin : upto + model.width])[: upto - begin]
        bare = np.flatnonzero(table[:, 1] < 0)
        at, size = np.nonzero(table >= 0)
        piece = np.concatenate([table[at, size].astype(np.int64), -2 - text[begin + bare].astype(np.int64)])
        at, size = np.concatenate([at, bare]), np.concatenate([size, np.ones(len(bare), np.int64)])
        order = np.argsort(at, kind="stable")
        for i, k, p in zip((at[order] + begin).tolist(), size[order].tolist(), piece[order].tolist(), strict=True):
            a = last[i]
            if a != -1 or i == 0:
                known = stays.get((a, p))
                if (stay(a, p) if known is None else known) and i + k <= n:
                    last[i + k] = p
    ends, at = array("q"), n
    while at:
        ends.append(at)
        at -= int(model.lengths[last[at]]) if last[at] >= 0 else 1
    final = np.frombuffer(last, np.int32)[np.frombuffer(ends, np.int64)[::-1]]
    out = model.ids[np.maximum(final, 0)]
    return _with_bytes(model, out, np.flatnonzero(final < 0), -2 - final[final < 0])[0]


def _with_bytes(model: Model, ids: np.ndarray, where: np.ndarray, letters: np.ndarray):
    """``ids`` with byte ids for the characters ``letters`` at ``where``, and the offsets of the old places in the new array."""
    count = np.ones(len(ids), np.int64)
    spelled = [model.byte_ids[list(chr(c).encode("utf-8", "surrogatepass"))] for c in letters.tolist()]
    count[where] = [len(b) for b in spelled]
    at = np.concatenate([[0], np.cumsum(count)])
    out = np.repeat(ids, count)
    for k, b in zip(at[where].tolist(), spelled, strict=True):
        out[k : k + len(b)] = b
    return out, at


def encode_segments(model: Model, segments: list[str], lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Ids of some segments one after the other, and the n + 1 offsets."""
    text = np.frombuffer("\0".join(segments).replace(" ", SPACE).encode("utf-32-le"), np.uint32)
    starts = np.concatenate([[0], np.cumsum(lengths + 1)[:-1]])
    table = edges(model, text)
    sym, size = _relaxed(model, table, starts, lengths)
    piece = table[sym, size]
    ids, at = _with_bytes(model, model.ids[piece], np.flatnonzero(piece < 0), text[sym[piece < 0]])
    return ids, at[np.append(np.searchsorted(sym, starts), len(sym))]


def _cut(data: np.ndarray, offs: np.ndarray, lone_newline: bool) -> np.ndarray:
    """Byte positions where segments begin: rows, runs of spaces, and newlines with what follows them where no piece holds one."""
    begins = np.zeros(len(data) + 1, bool)
    begins[offs] = True
    space = data == 32
    begins[:-1] |= space
    begins[1:-1] &= ~(space[1:] & space[:-1])
    begins[offs] = True
    if lone_newline:
        line = np.flatnonzero(data == 10)
        begins[line] = True
        begins[line + 1] = True
    begins[-1] = False
    return np.flatnonzero(begins)


def _ragged(starts: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Indices of runs one after the other."""
    total = np.cumsum(counts)
    return np.repeat(starts - total + counts, counts) + np.arange(total[-1] if len(total) else 0)


class Encoder:
    """Encodes texts, remembering segments."""

    def __init__(self, model: Model) -> None:
        self.model = model
        self._forget()

    def _forget(self) -> None:
        self.known: dict[str, int] = {}
        self.ids, self.offs = np.empty(0, np.int32), np.zeros(1, np.int64)

    def _learn(self, segments: list[str]) -> None:
        lengths = np.fromiter(map(len, segments), np.int64, len(segments))
        long = np.flatnonzero(lengths > LONG)
        upto = np.concatenate([[0], np.cumsum(lengths + 1)])
        parts, at = [], 0
        for stop, alone in [*((int(k), True) for k in long), (len(segments), False)]:
            while at < stop:
                k = min(stop, max(at + 1, int(np.searchsorted(upto, upto[at] + INDEXED, "right")) - 1))
                parts.append(encode_segments(self.model, segments[at:k], lengths[at:k]))
                at = k
            if alone:
                ids = _long_ids(self.model, segments[at].replace(" ", SPACE))
                parts.append((ids, np.array([0, len(ids)])))
                at += 1
        self.known.update(zip(segments, range(len(self.offs) - 1, len(self.offs) - 1 + len(segments)), strict=True))
        shifts = np.cumsum([len(self.ids), *(len(ids) for ids, _ in parts)])
        self.ids = np.concatenate([self.ids, *(ids for ids, _ in parts)])
        self.offs = np.concatenate([self.offs, *(offs[1:] + shift for (_, offs), shift in zip(parts, shifts, strict=False))])

    def encode_column(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray, pa.Array]:
        """Ids of all rows one after the other, their n + 1 offsets, and the texts as they were read (a leading space, no U+2581)."""
        texts = pc.replace_substring(pc.fill_null(texts.cast(pa.large_string()), ""), SPACE, " ")
        marked = pc.if_else(pc.equal(pc.binary_length(texts), 0), texts, pc.binary_join_element_wise(pa.scalar(" ", pa.large_string()), texts, pa.scalar("", pa.large_string())))
        _, offsets, values = marked.buffers()
        offs = np.frombuffer(offsets, np.int64, count=len(marked) + 1, offset=marked.offset * 8)
        if values is None or offs[0] == offs[-1]:
            return np.empty(0, np.int32), np.zeros(len(marked) + 1, np.int64), marked
        data = np.frombuffer(values, np.uint8)[offs[0] : offs[-1]]
        rows = offs - offs[0]
        begins = _cut(data, rows, self.model.lone_newline)
        cuts = np.append(begins, len(data)).astype(np.int64)
        segments = pa.LargeStringArray.from_buffers(len(begins), pa.py_buffer(cuts), pa.py_buffer(data)).dictionary_encode()
        distinct = segments.dictionary.to_numpy(zero_copy_only=False).tolist()
        if len(self.known) + len(distinct) > KNOWN:
            self._forget()
        self._learn([s for s in distinct if s not in self.known])
        place = np.fromiter(map(self.known.__getitem__, distinct), np.int64, len(distinct))[segments.indices.to_numpy()]
        count = self.offs[place + 1] - self.offs[place]
        at = np.concatenate([[0], np.cumsum(count)])
        return self.ids[_ragged(self.offs[place], count)], at[np.searchsorted(begins, rows)], marked

    def encode(self, texts: list[str]) -> list[np.ndarray]:
        ids, at, _ = self.encode_column(pa.array(texts, pa.large_string()))
        return [ids[a:b] for a, b in zip(at[:-1], at[1:], strict=True)]


def decode_rows(model: Model, ids: np.ndarray, at: np.ndarray) -> tuple[memoryview, np.ndarray]:
    """Bytes of the rows of ids, each with the leading space that encoding adds, and their n + 1 offsets."""
    spelled = model.bytes.take(pa.array(ids)).cast(pa.large_binary())
    _, offsets, values = spelled.buffers()
    offs = np.frombuffer(offsets, np.int64, count=len(spelled) + 1)
    return memoryview(values if values is not None else b""), offs[at]


def decode(model: Model, ids: np.ndarray) -> bytes:
    """UTF-8 bytes of a row of ids, without the leading space that encoding adds."""
    data = b"".join(model.bytes.take(pa.array(ids, pa.int64())).to_pylist())
    return data[1:] if data[:1] == b" " else data


def _groups(sizes: list[int | None]):
    at = 0
    while at < len(sizes):
        size, upto = 0, at
        while upto < len(sizes) and (upto == at or size + (sizes[upto] or 0) < PART):
            size += sizes[upto] or 0
            upto += 1
        yield at, upto
        at = upto


def _digests(model: Model, ids: np.ndarray, at: np.ndarray, read: pa.Array) -> list[pa.Array]:
    """SHA-256 of each row's ids and decoded bytes, and whether these are the row's text."""
    data, offs = decode_rows(model, ids, at)
    _, offsets, values = read.buffers()
    origin = np.frombuffer(offsets, np.int64, count=len(read) + 1, offset=read.offset * 8).tolist()
    source = memoryview(values if values is not None else b"")
    raw = memoryview(np.ascontiguousarray(ids)).cast("B") if len(ids) else memoryview(b"")
    of_ids = [hashlib.sha256(raw[4 * a : 4 * b]).hexdigest() for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)]
    spans = [(min(a + 1, b), b) for a, b in zip(offs[:-1].tolist(), offs[1:].tolist(), strict=True)]
    back = [hashlib.sha256(data[a:b]).hexdigest() for a, b in spans]
    same = [data[a:b] == source[min(c + 1, d) : d] for (a, b), c, d in zip(spans, origin[:-1], origin[1:], strict=True)]
    return [pa.array(of_ids, pa.string()), pa.array(back, pa.string()), pa.array(same, pa.bool_())]


def encoded(docs: DataFrame, model_file: str = MODEL, digests: bool = False) -> DataFrame:
    """``docs`` with ``n_tokens`` and ``ids``, or with ``digests`` the ids' and the decoded text's SHA-256 and ``round_trip``."""
    for name in ("n_tokens", "ids", "ids_sha256", "decoded_sha256", "round_trip"):
        if name in docs.columns:
            raise ValueError(f"a column named {name} clashes with the result")
    with open(model_file, "rb") as f:
        blob = docs.sparkSession.sparkContext.broadcast(f.read())
    carried = docs.columns if not digests else [c for c in docs.columns if c != "text"]
    added = "n_tokens bigint, " + ("ids_sha256 string, decoded_sha256 string, round_trip boolean" if digests else "ids array<int>")
    schema = ", ".join([*(f"`{c}` {t}" for c, t in docs.dtypes if c in carried), added])
    place = docs.columns.index("text")
    keep = [docs.columns.index(c) for c in carried]
    names = [*carried, "n_tokens", *(["ids_sha256", "decoded_sha256", "round_trip"] if digests else ["ids"])]

    def run(batches):
        release()  # what this worker still holds of steps before
        model = model_of(blob.value)
        encoder = Encoder(model)
        for batch in batches:
            texts = batch.column(place)
            for a, b in _groups(pc.binary_length(texts).to_pylist()):
                ids, at, read = encoder.encode_column(texts.slice(a, b - a))
                out = [batch.column(k).slice(a, b - a) for k in keep] + [pa.array(np.diff(at), pa.int64())]
                out += _digests(model, ids, at, read) if digests else [pa.ListArray.from_arrays(pa.array(at, pa.int32()), pa.array(ids, pa.int32()))]
                yield pa.RecordBatch.from_arrays(out, names=names)
                del ids, at, read, out
        del encoder
        release()

    return docs.mapInArrow(run, schema)


def decoded(tokens: DataFrame, model_file: str = MODEL) -> DataFrame:
    """``tokens`` with its ``ids`` column replaced by ``text``; null ids give null."""
    with open(model_file, "rb") as f:
        blob = tokens.sparkSession.sparkContext.broadcast(f.read())
    names = [c for c in tokens.columns if c != "ids"]
    schema = ", ".join([*(f"`{c}` {t}" for c, t in tokens.dtypes if c != "ids"), "text string"])
    place = tokens.columns.index("ids")

    def run(batches):
        model = model_of(blob.value)
        for batch in batches:
            texts = [None if r is None else decode(model, np.array(r, np.int64)).decode("utf-8", "replace") for r in batch.column(place).to_pylist()]
            yield pa.RecordBatch.from_arrays([*(batch.column(batch.schema.get_field_index(c)) for c in names), pa.array(texts, pa.string())], names=[*names, "text"])

    return tokens.mapInArrow(run, schema)

"""Streaming BPE: a bounded-lookahead encoder over the merge list, and an incremental decoder.

How far to the right can a token depend on symbols it does not hold? Whether merge (X, Y) fires at a place depends on Y's being
formed, and on no earlier merge taking Y for the symbols after it; each step of such a chain goes to a merge of higher
priority, so the chain ends. One pass over the merges in order of priority sums the longest chain in base symbols: `lookahead`. A
token that ends at least that far before the end of what has been read is final, since merge lists are proper (a token's parts
are always made before it). Encoding what follows a final token starts afresh, so the encoder
keeps `window` symbols at most, however long a word is.

Pieces of text come from the tokenizer's own definition: special strings, NFC, white space, lower case, then the split
pattern. No piece or special string has white space in it, so a text is read in blocks that end at white space: memory is that of a block, or of the longest run without white
space, and ids leave block by block, into the decoder and both digests. Short pieces seen lately are answered from a bounded memo.

Edge cases: null and empty texts give no ids and an empty decoded text; special strings inside texts become their special ids, as the
library does by default; bytes of any text can be encoded, so there is no unknown token; texts are never cut.
"""

from __future__ import annotations

import codecs
import hashlib
import heapq
import itertools
import json
import unicodedata
from array import array

import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession

MEMO_ENTRIES, MEMO_PIECE = 400_000, 64
SHORT = 24  # symbols
BLOCK = 1 << 16  # characters


def byte_symbols() -> list[str]:
    """The printable stand-in of each byte, by the public rule of byte-level BPE: visible Latin-1 characters stand for themselves, others follow from 256 on."""
    seen = [*range(33, 127), *range(161, 173), *range(174, 256)]
    spare = iter(range(256, 512))
    return [chr(b) if b in seen else chr(next(spare)) for b in range(256)]


_NO_MERGE = (1 << 60, -1)


class MergeTable:
    """Merges by pair of ids, and the lookahead that suffices for them."""

    def __init__(self, definition: dict):
        model = definition["model"]
        self.vocab: dict[str, int] = model["vocab"]
        self.suffix: str = model.get("end_of_word_suffix") or ""
        self.pairs: dict[tuple[int, int], tuple[int, int]] = {}
        ids = self.vocab
        for rank, pair in enumerate(model["merges"]):
            a, b = pair if isinstance(pair, list) else pair.split(" ")
            self.pairs.setdefault((ids[a], ids[b]), (rank, ids[a + b]))
        self.lookahead, longest = self._reach()
        self.window = self.lookahead + max(longest, self.lookahead, 64)
        symbols = byte_symbols()
        self.base = {s: ids[s] for s in symbols if s in ids}
        self.last = {s: ids[s + self.suffix] for s in symbols if s + self.suffix in ids}

    def _reach(self) -> tuple[int, int]:
        width: dict[int, int] = {}
        formed: dict[int, int] = {}  # symbols right of a token on which its being formed depends
        taken: dict[int, int] = {}  # the same, for its being taken by a merge with what follows
        for (a, b), (_, made) in sorted(self.pairs.items(), key=lambda x: x[1][0]):
            wa, wb = width.get(a, 1), width.get(b, 1)
            depends = max(formed.get(b, 0), taken.get(b, 0), formed.get(a, 0) - wb, 0)
            width[made] = wa + wb
            formed[made] = max(formed.get(made, 0), depends)
            taken[a] = max(taken.get(a, 0), wb + max(formed.get(b, 0), taken.get(b, 0)))
        longest = max(width.values(), default=1)
        return max([1, *formed.values(), *taken.values()]), longest

    def merge_short(self, ids: list[int]) -> list[int]:
        """Tokens of a short whole sequence: after a merge only the two pairs beside it are looked up anew."""
        get = self.pairs.get
        pairs = [get(p, _NO_MERGE) for p in itertools.pairwise(ids)]
        while pairs:
            best = min(pairs)
            if best is _NO_MERGE:
                break
            i = pairs.index(best)
            made = best[1]
            ids[i : i + 2] = [made]
            del pairs[i]
            if i:
                pairs[i - 1] = get((ids[i - 1], made), _NO_MERGE)
            if i < len(pairs):
                pairs[i] = get((made, ids[i + 1]), _NO_MERGE)
        return ids

    def merge(self, ids: list[int]) -> tuple[list[int], list[int]]:
        """Tokens of a whole sequence, and how many base symbols each holds."""
        n, pairs = len(ids), self.pairs
        if n == 1:
            return ids, [1]
        ids = list(ids)
        if n <= 24:
            widths = [1] * n
            while True:
                best, where = None, -1
                for i in range(len(ids) - 1):
                    m = pairs.get((ids[i], ids[i + 1]))
                    if m is not None and (best is None or m[0] < best[0]):
                        best, where = m, i
                if best is None:
                    return ids, widths
                ids[where : where + 2] = [best[1]]
                widths[where : where + 2] = [widths[where] + widths[where + 1]]
        widths = [1] * n
        after = list(range(1, n + 1))
        before = list(range(-1, n - 1))
        queue = [(m[0], i, m[1], ids[i], ids[i + 1]) for i in range(n - 1) if (m := pairs.get((ids[i], ids[i + 1])))]
        heapq.heapify(queue)
        while queue:
            _, i, made, left, right = heapq.heappop(queue)
            j = after[i] if widths[i] else n
            if not widths[i] or j >= n or ids[i] != left or ids[j] != right:
                continue
            ids[i] = made
            widths[i] += widths[j]
            widths[j] = 0
            after[i] = after[j]
            if after[i] < n:
                before[after[i]] = i
                if m := pairs.get((made, ids[after[i]])):
                    heapq.heappush(queue, (m[0], i, m[1], made, ids[after[i]]))
            if before[i] >= 0 and (m := pairs.get((ids[before[i]], made))):
                heapq.heappush(queue, (m[0], before[i], m[1], ids[before[i]], made))
        live = [i for i in range(n) if widths[i]]
        return [ids[i] for i in live], [widths[i] for i in live]


class Transducer:
    """Base symbols in, final tokens out; at most `window` symbols are held."""

    def __init__(self, table: MergeTable):
        self.table, self.held = table, []

    def push(self, symbols: list[int]) -> list[int]:
        out, at, window = [], 0, self.table.window
        while at < len(symbols):
            room = window - len(self.held)
            self.held += symbols[at : at + room]
            at += room
            if len(self.held) < window:
                break
            tokens, widths = self.table.merge(self.held)
            settled, edge = 0, len(self.held) - self.table.lookahead
            for token, width in zip(tokens, widths, strict=True):
                if settled + width > edge:
                    break
                settled += width
                out.append(token)
            del self.held[:settled]
        return out

    def finish(self) -> list[int]:
        held, self.held = self.held, []
        return self.table.merge(held)[0] if held else []


class _Memo(dict):
    def __init__(self, encoder: Encoder):
        super().__init__()
        self.encoder = encoder

    def __missing__(self, piece: str) -> bytes:
        got = array("I", self.encoder.piece_ids(piece)).tobytes()
        if len(piece) <= MEMO_PIECE:
            if len(self) >= MEMO_ENTRIES:
                self.clear()
            self[piece] = got
        return got


_SPACE = regex.compile("[ \\n]")


class Encoder:
    """A tokenizer definition (JSON text) as piece splitter and transducer."""

    def __init__(self, definition: str):
        spec = json.loads(definition)
        kinds = [n["type"] for n in (spec["normalizer"] or {}).get("normalizers", [])]
        splits = [p for p in spec["pre_tokenizer"]["pretokenizers"] if p["type"] == "Split"]
        if kinds != ["NFC", "Replace", "Lowercase"] or len(splits) != 1 or not splits[0]["invert"]:
            raise ValueError("this tokenizer's normaliser or splitter is not supported")
        self.table = MergeTable(spec)
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.cut = regex.compile("(" + "|".join(map(regex.escape, sorted(self.special, key=len, reverse=True))) + ")") if self.special else None
        self.pattern = regex.compile(splits[0]["pattern"]["Regex"])
        self.symbols = byte_symbols()
        self.names = {i: s for s, i in self.table.vocab.items()} | {i: s for s, i in self.special.items()}
        self.memo = _Memo(self)

    def piece_ids(self, piece: str) -> list[int]:
        raw, base, last = piece.encode(), self.table.base, self.table.last if self.table.suffix else self.table.base
        if len(raw) <= SHORT:  # less than a window: nothing leaves the transducer before its end
            return self.table.merge_short([*(base[self.symbols[b]] for b in raw[:-1]), last[self.symbols[raw[-1]]]])
        run, out = Transducer(self.table), []
        for at in range(0, len(raw) - 1, self.table.window):  # a window of symbols at a time
            out += run.push([base[self.symbols[b]] for b in raw[at : min(at + self.table.window, len(raw) - 1)]])
        return out + run.push([last[self.symbols[raw[-1]]]]) + run.finish()

    def stream(self, text: str):
        """Ids of a text, block by block, as native unsigned 32-bit integers."""
        at = 0
        while len(text) - at > BLOCK:
            space = _SPACE.search(text, at + BLOCK)
            if not space:
                break
            yield self._block(text[at : space.start()])
            at = space.start()
        yield self._block(text[at:] if at else text)

    def encode_bytes(self, text: str) -> bytes:
        return b"".join(self.stream(text))

    def _block(self, text: str) -> bytes:
        parts = self.cut.split(text) if self.cut and "<|" in text else [text]
        out = []
        for part in parts:
            if part in self.special:
                out.append(array("I", [self.special[part]]).tobytes())
            elif part:
                if not part.isascii():
                    # Capital sigma is lowered without regard to its place in the word, as the library does character by character.
                    part = unicodedata.normalize("NFC", part).replace("Σ", "σ")
                out += map(self.memo.__getitem__, self.pattern.findall(part.lower()))
        return b"".join(out)

    def encode(self, text: str) -> list[int]:
        return array("I", self.encode_bytes(text)).tolist()


class Decoder:
    """Ids in, text out as soon as it is known.

    mode 'pieces': the pieces' names with a space between them, which the library gives where a tokenizer defines no decoder.
    mode 'text': the pieces' bytes through a UTF-8 state machine; at most three bytes wait for their character, word ends become
    spaces and broken sequences U+FFFD.
    """

    def __init__(self, encoder: Encoder, mode: str = "pieces"):
        self.names, self.suffix, self.mode, self.begun = encoder.names, encoder.table.suffix, mode, False
        self.bytes_of = {s: b for b, s in enumerate(encoder.symbols)}
        self.special = set(encoder.special.values())
        self.utf8 = codecs.getincrementaldecoder("utf-8")("replace")

    def push(self, ids) -> str:
        if self.mode == "pieces":
            out = " ".join(map(self.names.__getitem__, ids))
            out, self.begun = (" " + out if self.begun and len(ids) else out), self.begun or len(ids) > 0
            return out
        out = []
        for i in ids:
            name = self.names[i]
            if i in self.special:
                out.append(self.utf8.decode(b"", True) + name)
                self.utf8.reset()
                continue
            ended = bool(self.suffix) and name.endswith(self.suffix)
            body = name[: -len(self.suffix)] if ended else name
            out.append(self.utf8.decode(bytes(self.bytes_of[c] for c in body)) + (" " if ended else ""))
        return "".join(out)

    def finish(self) -> str:
        return "" if self.mode == "pieces" else self.utf8.decode(b"", True)


CODEC_DDL = "id long, n_tokens long, ids_sha256 string, decoded_sha256 string"


def codec_digests(df: DataFrame, id_col: str, text_col: str, definition: str) -> DataFrame:
    """Encodes each text, decodes the ids, and digests both."""
    shared = df.sparkSession.sparkContext.broadcast(definition)

    def run(batches):
        import numpy as np

        encoder = Encoder(shared.value)
        for batch in batches:
            counts, coded, decoded = [], [], []
            for text in batch.column(1):
                decoder, n, ids, shown = Decoder(encoder), 0, hashlib.sha256(), hashlib.sha256()
                for raw in encoder.stream(text.as_py() or ""):
                    n += len(raw) // 4
                    ids.update(np.frombuffer(raw, np.uint32).astype("<u4").tobytes())
                    shown.update(decoder.push(array("I", raw)).encode())
                shown.update(decoder.finish().encode())
                counts.append(n)
                coded.append(ids.hexdigest())
                decoded.append(shown.hexdigest())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(counts, pa.int64()), pa.array(coded, pa.string()), pa.array(decoded, pa.string())], ["id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return df.select(df[id_col].cast("long").alias("id"), df[text_col].alias("text")).mapInArrow(run, CODEC_DDL)


IDS_DDL = "id long, ids array<int>"


def encode_texts(df: DataFrame, id_col: str, text_col: str, definition: str) -> DataFrame:
    """The ids themselves."""
    shared = df.sparkSession.sparkContext.broadcast(definition)

    def run(batches):
        encoder = Encoder(shared.value)
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([encoder.encode(t.as_py() or "") for t in batch.column(1)], pa.list_(pa.int32()))], ["id", "ids"])

    return df.select(df[id_col].cast("long").alias("id"), df[text_col].alias("text")).mapInArrow(run, IDS_DDL)


def default_definition() -> str:
    from ridsets import _tokenizer_assets

    with open(_tokenizer_assets.path("word_bpe_49k.json"), encoding="utf-8") as f:
        return f.read()


def op8_streaming_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = codec_digests(spark.read.parquet(f"{sf_dir}/documents.parquet"), "doc_id", "text", default_definition())
    return out.withColumnRenamed("id", "doc_id")

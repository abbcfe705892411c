"""Token ids as length-delimited binary records with an offset index.

A record file holds, for each text, an 8-byte length, its masked checksum, the serialized
sequence and the masked checksum of that. The index beside it holds each record's doc_id, offset and
number of ids, so records can be read in any order. Files follow each other in ascending doc_id.
"""

from __future__ import annotations

import json
import struct
import sys
import uuid
import zlib
from collections.abc import Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
from pyarrow import fs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .storage import new_folder, written
from .textvec import groups, utf8

END_ID = 1
#: Pieces that one worker remembers before it keeps only the half it needs most; new ones that are encoded together.
REMEMBERED, LEARNED = 300_000, 30_000
#: Bytes of texts that are encoded together.
GROUP = 1 << 21
#: Added to a rotated checksum, so that checksums of data that hold checksums stay telling; fixed value.
MASK = 0xA282EAD8
#: A record's head (length, its checksum) and the start of its body (id given, id, bytes of one token id).
_HEAD, _BODY = "<QI", "<?qB"
_ENTRY = [("given", "?"), ("doc_id", "<i8"), ("offset", "<u8"), ("n", "<u4")]
#: The normaliser and splitter for which encoding word by word, and pieces of Latin words one by one, gives the same ids.
_PIECES = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
_NORMALIZER = {"type": "Sequence", "normalizers": [{"type": "NFC"}, {"type": "Replace", "pattern": {"Regex": r"\s+"}, "content": " "}, {"type": "Lowercase"}]}
_SPLITTER = {"type": "Sequence", "pretokenizers": [{"type": "Split", "pattern": {"Regex": _PIECES}, "behavior": "Removed", "invert": True}, {"type": "ByteLevel", "add_prefix_space": False, "trim_offsets": True, "use_regex": False}]}


def masked(data: bytes) -> int:
    c = zlib.crc32(data)
    return ((c >> 15 | c << 17) + MASK) & 0xFFFFFFFF


def byte_letters() -> dict[int, int]:
    """The character that stands for each byte in a byte-level vocabulary: printable bytes for themselves, the rest from 256 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in plain]
    return {b: b for b in plain} | {b: 256 + k for k, b in enumerate(rest)}


class Ragged:
    """Lists of ids by name, held as one array: a name's code says where its list is."""

    def __init__(self) -> None:
        self.code: dict[str, int] = {}
        self.ids, self.size, self.first, self.asked = (np.zeros(0, np.int32) for _ in range(4))

    def add(self, names: list[str], ids: np.ndarray, size: np.ndarray) -> None:
        self.code.update(zip(names, range(len(self.code), len(self.code) + len(names))))
        self.first = np.append(self.first, (len(self.ids) + np.cumsum(size) - size).astype(np.int32))
        self.ids, self.size = np.append(self.ids, ids.astype(np.int32)), np.append(self.size, size.astype(np.int32))
        self.asked = np.append(self.asked, np.zeros(len(names), np.int32))

    def trimmed(self, most: int) -> None:
        """Where more than ``most`` names are held, keep the half that was asked for most often."""
        if len(self.code) <= most:
            return
        kept = np.sort(np.argsort(-self.asked, kind="stable")[: most // 2])
        kept = kept[self.asked[kept] > 1]
        names, ids, size = list(self.code), self.gathered(kept)[0], self.size[kept]
        names = [names[k] for k in kept.tolist()]
        self.__init__()
        self.add(names, ids, size)

    def codes(self, names: list[str]) -> np.ndarray:
        return np.fromiter(map(self.code.__getitem__, names), np.int32, len(names))

    def gathered(self, codes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The lists of the codes, one after another, and where each begins (and the last ends)."""
        n = self.size[codes]
        upto = np.append(0, np.cumsum(n, dtype=np.int64))
        return self.ids[np.arange(upto[-1]) + np.repeat(self.first[codes] - upto[:-1], n)], upto


def _kinds() -> np.ndarray:
    """Of each byte: 0 white space, 1 letter (of ASCII, or a byte of U+00C0 to U+00FF), 2 digit, 3 other ASCII, 4 anything else."""
    table = np.full(256, 4, np.uint8)
    table[33:127] = 3
    table[[9, 10, 11, 12, 13, 32]] = 0
    table[48:58] = 2
    for first, last in ((65, 91), (97, 123), (0x80, 0xC0), (0xC3, 0xC4)):
        table[first:last] = 1
    return table


KINDS = _kinds()


class Encoder:
    """Ids of texts by a tokenizer file; pieces of words seen before are not encoded again.

    The ids equal those of ``Tokenizer.encode(text, add_special_tokens=False)``: the splitter never joins what white space
    parts, so words can be taken one by one. Words of ASCII and the letters U+00C0 to U+00FF are folded and
    split here, by array operations on their bytes, into the splitter's own pieces; a word with anything else in it is
    given to the tokenizer whole.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.whole = Tokenizer.from_file(path)
        spec = json.loads(self.whole.to_str())
        self.by_word = spec["normalizer"] == _NORMALIZER and spec["pre_tokenizer"] == _SPLITTER and not any(" " in a["content"] or a["lstrip"] or a["rstrip"] for a in spec["added_tokens"])
        self.heads = {a["content"].encode()[:2] for a in spec["added_tokens"]}
        self.letters = byte_letters()
        self.pieces = Ragged()

    def __call__(self, text: str) -> list[int]:
        raw = np.frombuffer(text.encode(), np.uint8)
        return self.many(raw, np.array([0, len(raw)]))[0].tolist()

    def split(self, buf: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """The folded bytes, where pieces begin (white space is pieces too; the end of the bytes last), and which pieces are whole words for the tokenizer."""
        n = len(buf)
        kind = KINDS[buf]
        after = np.append(buf[1:], np.uint8(0))
        lead = buf == 0xC3
        # letters of two bytes: only the pairs C3 80 .. C3 BF without the signs of multiplication and division
        tail = np.zeros(n, bool)
        tail[1:] = lead[:-1]
        odd = (kind == 4) | (kind == 1) & (buf >= 0x80) & (buf < 0xC0) & ~tail | lead & ((after == 0x97) | (after == 0xB7))
        for head in self.heads:
            odd |= (buf == head[0]) & (after == head[1]) if len(head) > 1 else buf == head[0]
        low = buf.copy()
        low[(buf >= 65) & (buf <= 90) | tail & (buf < 0x9F)] += 32
        white = kind == 0
        first = np.empty(n + 1, bool)
        first[0] = first[n] = True
        np.not_equal(kind[1:], kind[:-1], out=first[1:n])
        first[:n] |= kind == 2
        first[offsets] = True
        # a lone apostrophe takes some endings with it
        quote = np.flatnonzero((low == 39) & first[:-1] & first[1:])
        quote = quote[quote + 1 < n]
        one, two = low[quote + 1], low[np.minimum(quote + 2, n - 1)]
        none = first[np.minimum(quote + 2, n)]  # the letters end after one
        short = (one == 115) | (one == 116) | (one == 109) | (one == 100)
        long = ((one == 114) | (one == 118)) & (two == 101) | (one == 108) & (two == 108)
        take = np.where(kind[quote + 1] != 1, 0, np.where(short, 2, np.where(long & ~none, 3, 0)))
        joined_ = (take > 0) & ~np.isin(quote + 1, offsets)
        first[quote[joined_] + 1] = False
        first[quote[joined_] + take[joined_]] = True
        whole = np.zeros(0, np.int64)
        if odd.any():
            # back to whole words where a byte is odd
            edge = np.empty(n, bool)
            edge[0] = True
            np.not_equal(white[1:], white[:-1], out=edge[1:])
            edge[offsets[offsets < n]] = True
            word = np.cumsum(edge) - 1
            strange = np.zeros(int(word[-1]) + 1, bool)
            strange[word[odd]] = True
            inside = strange[word]
            first[:n] = np.where(inside, edge, first[:n])
            low[inside] = buf[inside]
            whole = np.flatnonzero(inside & edge)
        starts = np.flatnonzero(first)
        return low, starts, np.isin(starts[:-1], whole) if len(whole) else np.zeros(len(starts) - 1, bool)

    def learn(self, names: list[bytes], whole: list[bool]) -> None:
        """Encode distinct pieces that are not known yet; words for the tokenizer have a 0 byte before them."""
        plain, rest = [p for p, w in zip(names, whole) if not w], [p for p, w in zip(names, whole) if w]
        spelled = [p.decode("latin1").translate(self.letters) for p in plain]
        found = [[] if p.isspace() else [t.id for t in self.whole.model.tokenize(x)] for p, x in zip(plain, spelled)]
        found += [e.ids for e in self.whole.encode_batch([p[1:].decode() for p in rest], add_special_tokens=False)] if rest else []
        self.pieces.add(plain + rest, np.fromiter(chain.from_iterable(found), np.int32), np.fromiter(map(len, found), np.int32, len(found)))

    def many(self, buf: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The ids of all texts (UTF-8 bytes and the texts' offsets), one after another, and how many each has."""
        n = len(offsets) - 1
        if not self.by_word:
            found = [self.whole.encode(buf[a:b].tobytes().decode(), add_special_tokens=False).ids for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist())]
            return np.fromiter(chain.from_iterable(found), np.int64), np.fromiter(map(len, found), np.int64, n)
        if not len(buf):
            return np.zeros(0, np.int64), np.zeros(n, np.int64)
        low, starts, strange = self.split(buf, offsets)
        parts = pa.Array.from_buffers(pa.binary(), len(starts) - 1, [None, pa.py_buffer(starts.astype(np.int32)), pa.py_buffer(low)])
        coded = parts.dictionary_encode()
        names, place = coded.dictionary.to_numpy(zero_copy_only=False).tolist(), coded.indices.to_numpy()
        if strange.any():  # equal bytes may be a piece here and a whole word there
            where = np.flatnonzero(strange)
            own, number = np.unique(place[where], return_inverse=True)
            place = place.copy()
            place[where] = len(names) + number
            names += [b"\0" + names[k] for k in own.tolist()]
        self.pieces.trimmed(REMEMBERED)
        held = self.pieces.code
        new = [p for p in names if p not in held]
        for k in range(0, len(new), LEARNED):
            part = new[k : k + LEARNED]
            self.learn(part, [p[:1] == b"\0" for p in part])
        codes = self.pieces.codes(names)
        self.pieces.asked[codes] += 1
        ids, upto = self.pieces.gathered(codes[place])
        return ids, np.diff(upto[np.searchsorted(starts, offsets)])


def encoder(path: str) -> Encoder:
    """One for each worker process, kept between tasks."""
    kept = sys.modules.setdefault("proxscan-encoders", {})  # functions pickled by value have no lasting module of their own
    if path not in kept:
        kept[path] = Encoder(path)
    return kept[path]


def frame(doc_id: int | None, ids: np.ndarray, width: int) -> bytes:
    body = struct.pack(_BODY, doc_id is not None, doc_id or 0, width) + ids.astype(f"<u{width}").tobytes()
    size = struct.pack("<Q", len(body))
    return size + struct.pack("<I", masked(size)) + body + struct.pack("<I", masked(body))


def unframe(read, at: str) -> tuple[int | None, np.ndarray] | None:
    """The next record of ``read(n) -> bytes``: its doc_id and ids; None at the end. Raises on a wrong checksum."""
    head = read(12)
    if not head:
        return None
    size, check = struct.unpack(_HEAD, head)
    if masked(head[:8]) != check:
        raise ValueError(f"{at}: a record's length doesn't match its checksum")
    body = read(size + 4)
    if len(body) < size + 4 or masked(body[:-4]) != struct.unpack("<I", body[-4:])[0]:
        raise ValueError(f"{at}: a record doesn't match its checksum")
    given, doc_id, width = struct.unpack_from(_BODY, body)
    return doc_id if given else None, np.frombuffer(body, f"<u{width}", offset=struct.calcsize(_BODY), count=(size - struct.calcsize(_BODY)) // width)


def read_at(uri: str, offset: int) -> tuple[int | None, np.ndarray]:
    """The record at an offset of the index."""
    where, path = fs.FileSystem.from_uri(uri)
    with where.open_input_file(path) as f:
        f.seek(offset)
        return unframe(f.read, uri)


def read_index(uri: str) -> np.ndarray:
    where, path = fs.FileSystem.from_uri(uri + ".index")
    with where.open_input_file(path) as f:
        return np.frombuffer(f.read(), _ENTRY)


def encoded(docs: DataFrame, tokenizer_path: str, width: int) -> DataFrame:
    """doc_id, ids (packed, each in ``width`` bytes, the end id last) of every whole text; null texts are empty."""
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = encoder(tokenizer_path)
        for batch in batches:
            buf, offsets = utf8(batch.column(1))
            for a, b in groups(offsets, GROUP):
                ids, n = encode.many(buf[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a])
                stops = np.cumsum(n + 1)
                packed = np.full(int(stops[-1]), END_ID, f"<u{width}")
                packed[np.arange(len(ids)) + np.repeat(np.arange(b - a), n)] = ids
                ends = np.append(0, stops * width).astype(np.int32)
                out = pa.Array.from_buffers(pa.binary(), b - a, [None, pa.py_buffer(ends), pa.py_buffer(packed)])
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), out], ["doc_id", "ids"])

    return docs.select("doc_id", F.col("text").cast("string")).mapInArrow(run, f"doc_id {kind}, ids binary")


def write_records(docs: DataFrame, tokenizer_path: str, files: int | None = None, folder: str | None = None) -> DataFrame:
    """Write the ids of all texts in ascending doc_id to ``files`` record files (about as many as input
    partitions) and return their list: part, path, rows, tokens, start (ids in all files before).

    A task names its files anew each time it runs and only the list says which files count,
    so a task that is run again does no harm.
    """
    from tokenizers import Tokenizer

    spark = docs.sparkSession
    width = 2 if max(Tokenizer.from_file(tokenizer_path).get_vocab_size(with_added_tokens=True), END_ID + 1) <= 1 << 16 else 4
    n = files or max(1, docs.rdd.getNumPartitions())
    folder = folder or new_folder(spark, "records")
    points = ", ".join(str(k / n) for k in range(1, n))
    cuts = sorted({*(docs.select(F.expr(f"approx_percentile(doc_id, array({points}), {max(10_000, 20 * n)})")).first()[0] or ())}) if n > 1 else []
    part = F.expr(f"aggregate(array({', '.join(f'{c}L' for c in cuts)}), 0, (a, c) -> a + if(doc_id > c, 1, 0))") if cuts else F.lit(0)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out = index = None
        rows = tokens = offset = 0
        for batch in batches:
            for number, doc_id, packed in zip(*(c.to_pylist() for c in batch.columns)):
                if out is None:
                    uri = f"{folder}/part-{number:06d}-{uuid.uuid4().hex}.records"
                    where, path = fs.FileSystem.from_uri(uri)
                    where.create_dir(path.rpartition("/")[0], recursive=True)
                    out, index, first = where.open_output_stream(path), where.open_output_stream(path + ".index"), number
                ids = np.frombuffer(packed, f"<u{width}")
                record = frame(doc_id, ids, width)
                out.write(record)
                index.write(np.array([(doc_id is not None, doc_id or 0, offset, len(ids))], _ENTRY).tobytes())
                rows, tokens, offset = rows + 1, tokens + len(ids), offset + len(record)
        if out is not None:
            out.close()
            index.close()
            yield pa.RecordBatch.from_pylist([{"part": first, "path": uri, "rows": rows, "tokens": tokens}])

    dealt = encoded(docs, tokenizer_path, width).select(part.cast("int").alias("part"), F.col("doc_id").cast("bigint").alias("doc_id"), "ids")
    dealt = dealt.withColumn("part", F.coalesce("part", F.lit(0))).repartitionById(len(cuts) + 1, F.col("part"))
    made = dealt.sortWithinPartitions("part", "doc_id", "ids").mapInArrow(run, "part long, path string, rows long, tokens long")
    listed = written(made, "record-files")
    # a line for each file: as many as input partitions
    from pyspark.sql import Window

    before = F.sum("tokens").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1))
    return listed.withColumn("start", F.coalesce(before, F.lit(0)).cast("bigint"))


def read_records(files: DataFrame) -> DataFrame:
    """Read record files again, checking every checksum: doc_id, start, n_tokens, ids_crc32 (of the ids as unsigned 32-bit)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names, types = ["doc_id", "start", "n_tokens", "ids_crc32"], [pa.int64()] * 4
        for batch in batches:
            for uri, start in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                where, path = fs.FileSystem.from_uri(uri)
                rows = []
                with where.open_input_stream(path, buffer_size=1 << 20) as f:
                    while (got := unframe(f.read, uri)) is not None:
                        doc_id, ids = got
                        rows.append((doc_id, start, len(ids), zlib.crc32(ids.astype("<u4").tobytes())))
                        start += len(ids)
                        if len(rows) == 8192:
                            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), types)], names)
                            rows = []
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), types)], names)

    n = max(1, min(files.count(), 1 << 16))
    return files.select("path", "start").repartition(n).mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long")


def token_records(docs: DataFrame, tokenizer_path: str, files: int | None = None) -> DataFrame:
    """Write all texts' ids and read them back: doc_id, start (ids of all documents before), n_tokens, ids_crc32.

    Null and empty texts have the end id alone; null ids come first; rows with equal ids follow each
    other by their token ids; an empty table gives no file and no rows. Columns besides doc_id (an
    integer) and text are not read.
    """
    return read_records(write_records(docs, tokenizer_path, files))

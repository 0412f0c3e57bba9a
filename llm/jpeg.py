"""Media columns: baseline JPEG written from bytes and read as DC thumbnails.

A payload byte b becomes a flat 8 x 8 block of luminance b: its DC coefficient
over the quantiser is b - 128 and it has no AC coefficient, so the picture's
DC-only thumbnail is the payload, bit for bit. A restart marker ends every row
of blocks. The reader handles any baseline picture of one scan: it parses the
markers, splits the scan at the restart markers and Huffman-decodes all
intervals of all pictures of a batch in step, in numpy; AC codes are passed
over and only luminance DC values are kept.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from llm.common import as_bytes, docs_of, slices

#: Payloads are padded with 255 to a multiple of this.
UNIT = 576
#: Blocks across, and rows of blocks in one picture at most; a longer payload
#: is a sequence of pictures.
ACROSS, MOST_ROWS = 24, 8184
#: Blocks that are coded or decoded at once (about 110 bytes each).
LOT = 1 << 19
#: Number of DC codes of each length 1..16 in the standard's luminance table (fixed values).
DC_LENGTHS = bytes([0, 1, 5, 1, 1, 1, 1, 1, 1, 0, 0, 0, 0, 0, 0, 0])
DC_SYMBOLS = bytes(range(12))
AC_LENGTHS, AC_SYMBOLS = bytes([1] + [0] * 15), bytes([0])  # end of block alone


def _segment(marker: int, body: bytes) -> bytes:
    return bytes([0xFF, marker]) + (len(body) + 2).to_bytes(2, "big") + body


def _codes(lengths: bytes, symbols: bytes) -> Iterator[tuple[int, int, int]]:
    """(symbol, code, length) of a canonical Huffman table."""
    code, at = 0, 0
    for size, count in enumerate(lengths, 1):
        for _ in range(count):
            yield symbols[at], code, size
            code, at = code + 1, at + 1
        code <<= 1


def _header(rows: int) -> bytes:
    frame = bytes([8]) + (8 * rows).to_bytes(2, "big") + (8 * ACROSS).to_bytes(2, "big") + bytes([1, 1, 0x11, 0])
    return b"".join([
        b"\xff\xd8",
        _segment(0xDB, bytes([0, 8]) + bytes([1]) * 63),
        _segment(0xC0, frame),
        _segment(0xC4, bytes([0x00]) + DC_LENGTHS + DC_SYMBOLS),
        _segment(0xC4, bytes([0x10]) + AC_LENGTHS + AC_SYMBOLS),
        _segment(0xDD, ACROSS.to_bytes(2, "big")),
        _segment(0xDA, bytes([1, 1, 0x00, 0, 63, 0])),
    ])


def padded(data: bytes) -> bytes:
    return data + b"\xff" * (-len(data) % UNIT if data else UNIT)


def write_pictures(payloads: list[bytes]) -> list[bytes]:
    """JPEG bytes of each payload (lengths: positive multiples of UNIT)."""
    code_of, size_of = np.zeros(12, dtype=np.int64), np.zeros(12, dtype=np.int64)
    for symbol, code, size in _codes(DC_LENGTHS, DC_SYMBOLS):
        code_of[symbol], size_of[symbol] = code, size
    values = np.frombuffer(b"".join(payloads), dtype=np.uint8).astype(np.int64).reshape(-1, ACROSS) - 128
    diff = values.copy()
    diff[:, 1:] -= values[:, :-1]
    category = np.ceil(np.log2(np.abs(diff) + 1)).astype(np.int64)
    bits = np.where(diff >= 0, diff, diff + (1 << category) - 1)
    size = size_of[category] + category + 1
    word = (code_of[category] << category | bits) << 1
    ends = np.cumsum(size, axis=1)
    filled = ends[:, -1]
    row_bytes = (filled + 7) // 8
    first = np.concatenate([[0], np.cumsum(row_bytes)])
    at = (ends - size) + 8 * first[:-1, None]
    shifted = (word << (24 - size - (at & 7))).ravel()
    byte = (at >> 3).ravel()
    total = int(first[-1])
    stream = sum(np.bincount(byte + k, weights=shifted >> (16 - 8 * k) & 255, minlength=total + 2)[:total] for k in range(3)).astype(np.int64)
    stream[first[1:] - 1] |= (1 << (8 * row_bytes - filled)) - 1
    # Where each picture begins and ends, in rows of blocks.
    begins, owner = [], []
    row = 0
    for i, payload in enumerate(payloads):
        for part in range(0, len(payload) // ACROSS, MOST_ROWS):
            begins.append(row + part)
            owner.append(i)
        row += len(payload) // ACROSS
    begins = np.array([*begins, row])
    picture = np.repeat(np.arange(len(owner)), np.diff(begins))
    inner = np.arange(row) - begins[picture]
    marked = np.append(begins[picture[1:]] != np.arange(1, row), False)  # a restart marker follows unless the picture ends
    full = stream == 255
    shift = np.cumsum(full) - full + np.repeat(2 * (np.cumsum(marked) - marked), row_bytes)
    out = np.zeros(total + int(full.sum()) + 2 * int(marked.sum()), dtype=np.uint8)
    place = np.arange(total) + shift
    out[place] = stream
    last = place[first[1:] - 1] + full[first[1:] - 1]
    out[last[marked] + 1] = 255
    out[last[marked] + 2] = 0xD0 + inner[marked] % 8
    data = out.tobytes()
    start_at, end_at = place[first[begins[:-1]]], last[begins[1:] - 1] + 1
    result = [b""] * len(payloads)
    for k, i in enumerate(owner):
        result[i] += _header(int(begins[k + 1] - begins[k])) + data[start_at[k] : end_at[k]] + b"\xff\xd9"
    return result


@dataclass
class Picture:
    """What the markers of one baseline picture say."""

    width: int = 0
    height: int = 0
    restart: int = 0
    components: list[tuple[int, int, int, int]] = field(default_factory=list)  # id, across, down, quantiser
    tables: dict[int, bytes] = field(default_factory=dict)  # class and number -> lengths and symbols
    quantisers: dict[int, int] = field(default_factory=dict)  # number -> DC step
    scan: list[tuple[int, int, int]] = field(default_factory=list)  # component index, DC table, AC table
    data: bytes = b""

    def kind(self) -> tuple:
        return (tuple(c[1:] for c in self.components), tuple(sorted(self.tables.items())), tuple(self.scan))


def parse(data: bytes, at: int = 0) -> tuple[Picture, int]:
    """The picture that begins at ``at`` and the place behind it."""
    if data[at : at + 2] != b"\xff\xd8":
        raise ValueError("no start of image")
    found, at = Picture(), at + 2
    while True:
        if data[at] != 0xFF:
            raise ValueError("marker expected")
        marker = data[at + 1]
        if marker == 0xFF:
            at += 1
            continue
        if marker == 0xD9:
            return found, at + 2
        size = int.from_bytes(data[at + 2 : at + 4], "big")
        body, at = data[at + 4 : at + 2 + size], at + 2 + size
        if marker == 0xDB:
            while body:
                wide = body[0] >> 4
                found.quantisers[body[0] & 15] = int.from_bytes(body[1 : 2 + wide], "big")
                body = body[1 + 64 * (1 + wide) :]
        elif marker == 0xC0:
            found.height, found.width = int.from_bytes(body[1:3], "big"), int.from_bytes(body[3:5], "big")
            found.components = [(body[i], body[i + 1] >> 4, body[i + 1] & 15, body[i + 2]) for i in range(6, 6 + 3 * body[5], 3)]
        elif 0xC1 <= marker <= 0xCF and marker not in (0xC4, 0xC8, 0xCC):
            raise ValueError("not a baseline picture")
        elif marker == 0xC4:
            while body:
                count = sum(body[1:17])
                found.tables[body[0]] = body[1 : 17 + count]
                body = body[17 + count :]
        elif marker == 0xDD:
            found.restart = int.from_bytes(body[:2], "big")
        elif marker == 0xDA:
            index = {c[0]: k for k, c in enumerate(found.components)}
            found.scan = [(index[body[i]], body[i + 1] >> 4, body[i + 1] & 15) for i in range(1, 1 + 2 * body[0], 2)]
            end = at
            while True:
                end = data.index(b"\xff", end)
                if data[end + 1] == 0 or 0xD0 <= data[end + 1] <= 0xD7:
                    end += 2
                else:
                    break
            found.data, at = data[at:end], end


def _lookup(table: bytes) -> tuple[np.ndarray, np.ndarray]:
    """Length and symbol by the next 16 bits."""
    sizes, symbols = np.full(1 << 16, 16, dtype=np.int64), np.zeros(1 << 16, dtype=np.int64)
    for symbol, code, size in _codes(table[:16], table[16:]):
        low = code << (16 - size)
        sizes[low : low + (1 << (16 - size))] = size
        symbols[low : low + (1 << (16 - size))] = symbol
    return sizes, symbols


def _intervals(pictures: list[Picture]) -> tuple[np.ndarray, np.ndarray]:
    """All scans without stuffing and markers, and where intervals begin."""
    raw = np.frombuffer(b"".join(p.data for p in pictures), dtype=np.uint8)
    starts = np.cumsum([0] + [len(p.data) for p in pictures[:-1]])
    after = np.append(raw[1:], 0)
    full = raw == 255
    marker = full & (after >= 0xD0) & (after <= 0xD7)
    stuffed = full & (after == 0)
    gone = np.zeros(len(raw) + 1, dtype=bool)
    gone[:-1] |= marker
    gone[1:] |= marker | stuffed
    gone = gone[:-1]
    begin = np.sort(np.concatenate([starts, np.flatnonzero(marker) + 2]))
    return raw[~gone], begin - np.concatenate([[0], np.cumsum(gone)])[begin]


def luminance(pictures: list[Picture]) -> list[np.ndarray]:
    """DC-only luminance thumbnail of each picture, all of one kind."""
    head = pictures[0]
    lookups = {number: _lookup(table) for number, table in head.tables.items()}
    alone = len(head.scan) == 1  # a scan of one component has one block to a unit
    wide, high = max(c[1] for c in head.components), max(c[2] for c in head.components)
    units = []
    for p in pictures:
        if alone:
            units.append((-(-p.width // 8), -(-p.height // 8)))
        else:
            units.append((-(-p.width // (8 * wide)), -(-p.height // (8 * high))))
    clean, begin = _intervals(pictures)
    clean = np.concatenate([clean.astype(np.int64), np.full(8, 255)])
    words = clean[:-3] << 24 | clean[1:-2] << 16 | clean[2:-1] << 8 | clean[3:]
    todo, home = [], []
    for (across, down), p in zip(units, pictures, strict=True):
        step = p.restart or across * down
        todo += [min(step, across * down - at) for at in range(0, across * down, step)]
    todo = np.array(todo)
    if len(todo) != len(begin):
        raise ValueError("restart markers do not fit the picture")
    home = np.cumsum(todo) - todo
    layout = [(k, dc, ac, 1 if alone else head.components[k][1] * head.components[k][2]) for k, dc, ac in head.scan]
    per_unit = next((blocks for k, _, _, blocks in layout if k == 0), 0)
    kept = np.zeros((int(todo.sum()), per_unit), dtype=np.int64)
    position = begin * 8
    level = np.zeros((len(todo), len(head.components)), dtype=np.int64)

    def peek(where: np.ndarray, bits: int = 16) -> np.ndarray:
        return (words[where >> 3] << (where & 7) & 0xFFFFFFFF) >> (32 - bits)

    for unit in range(int(todo.max())):
        live = np.flatnonzero(todo > unit)
        if len(live) == len(todo):
            live = slice(None)
        where = position[live]
        for k, dc, ac, blocks in layout:
            dc_size, dc_symbol = lookups[dc]
            ac_size, ac_symbol = lookups[16 + ac]
            for block in range(blocks):
                code = peek(where)
                size = dc_symbol[code]
                where = where + dc_size[code]
                value = peek(where) >> (16 - size)
                where = where + size
                value = np.where(value < (1 << size) >> 1, value - (1 << size) + 1, value)
                level[live, k] += np.where(size > 0, value, 0)
                if k == 0:
                    kept[home[live] + unit, block] = level[live, 0]
                open_, at = np.arange(len(where)), np.ones(len(where), dtype=np.int64)
                while len(open_):
                    code = peek(where[open_])
                    symbol = ac_symbol[code]
                    where[open_] += ac_size[code] + (symbol & 15)
                    at[open_] += (symbol >> 4) + 1
                    open_ = open_[(symbol != 0) & (at[open_] < 64)]
        position[live] = where
    out, used = [], 0
    for p, (across, down) in zip(pictures, units, strict=True):
        own = kept[used : used + across * down]
        used += across * down
        if not alone:
            h, v = p.components[0][1], p.components[0][2]
            own = own.reshape(down, across, v, h).transpose(0, 2, 1, 3).reshape(down * v, across * h)
        else:
            own = own.reshape(down, across)
        cols, rows = -(-p.width * p.components[0][1] // (8 * wide)), -(-p.height * p.components[0][2] // (8 * high))
        out.append(np.clip(np.round(own[:rows, :cols] * p.quantisers[p.components[0][3]] / 8 + 128), 0, 255).astype(np.uint8))
    return out


def _lots(items: list, size) -> Iterator[list]:
    """Neighbours whose sizes together do not pass ``LOT``."""
    lot, held = [], 0
    for item in items:
        if lot and held + size(item) > LOT:
            yield lot
            lot, held = [], 0
        lot.append(item)
        held += size(item)
    if lot:
        yield lot


def store_payloads(payloads: list[bytes]) -> list[bytes]:
    """``write_pictures`` with bounded work space: a lot of pictures at once."""
    step = ACROSS * MOST_ROWS
    parts = [(i, payload[at : at + step]) for i, payload in enumerate(payloads) for at in range(0, len(payload), step)]
    out: list[list[bytes]] = [[] for _ in payloads]
    for lot in _lots(parts, lambda part: len(part[1])):
        for (i, _), data in zip(lot, write_pictures([part for _, part in lot]), strict=True):
            out[i].append(data)
    return [b"".join(pieces) for pieces in out]


def read_pictures(stored: list[bytes]) -> list[tuple[list[Picture], list[np.ndarray]]]:
    """The pictures and thumbnails of each stored sequence of pictures."""
    parsed: list[list[Picture]] = []
    kinds: dict[tuple, list[tuple[int, int]]] = {}
    for i, data in enumerate(stored):
        own, at = [], 0
        while at < len(data):
            picture, at = parse(data, at)
            kinds.setdefault(picture.kind(), []).append((i, len(own)))
            own.append(picture)
        parsed.append(own)
    thumbs: list[list] = [[None] * len(own) for own in parsed]
    for places in kinds.values():
        for lot in _lots(places, lambda place: parsed[place[0]][place[1]].width * parsed[place[0]][place[1]].height // 64):
            for (i, k), thumb in zip(lot, luminance([parsed[i][k] for i, k in lot]), strict=True):
                thumbs[i][k] = thumb
    return list(zip(parsed, thumbs, strict=True))


def thumbnail_hash(thumb: np.ndarray) -> str:
    """64 bits, one for each field of an 8 x 8 grid: brighter than the mean."""
    rows = np.linspace(0, thumb.shape[0], 9).astype(int)[:-1]
    cols = np.linspace(0, thumb.shape[1], 9).astype(int)[:-1]
    sums = np.add.reduceat(np.add.reduceat(thumb.astype(np.int64), rows, axis=0), cols, axis=1)
    area = np.outer(np.diff(np.append(rows, thumb.shape[0])), np.diff(np.append(cols, thumb.shape[1])))
    bits = (sums * thumb.size > int(thumb.sum(dtype=np.int64)) * np.maximum(area, 1)).ravel()
    return np.packbits(bits).tobytes().hex()


def _store(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for part in slices(batches, 64):
        texts = [t or b"" for t in as_bytes(part.column(1))]
        yield pa.RecordBatch.from_arrays([part.column(0), pa.array([len(t) for t in texts], pa.int64()), pa.array(store_payloads([padded(t) for t in texts]), pa.binary())], ["doc_id", "n_bytes", "media"])


def _features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for part in slices(batches, 64):
        media = part.column(2).to_pylist()
        rows = []
        for data, (pictures, thumbs) in zip(media, read_pictures(media), strict=True):
            payload = b"".join(t.tobytes() for t in thumbs)
            size = f"{pictures[0].width}x{sum(p.height for p in pictures)}"
            rows.append((len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-32:]), len(data), hashlib.sha256(data).hexdigest(), f"{size}:{thumbnail_hash(np.vstack(thumbs))}"))
        kinds = (pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string())
        yield pa.RecordBatch.from_arrays(
            [part.column(0), part.column(1), *(pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True))],
            ["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"],
        )


def store_media(docs: DataFrame) -> DataFrame:
    """doc_id, n_bytes and the media column of every text (null: empty)."""
    return docs_of(docs).mapInArrow(_store, "doc_id long, n_bytes long, media binary")


def media_features(media: DataFrame) -> DataFrame:
    """Sizes, digests, picture dimensions and thumbnail hash of stored media,
    all from the stored bytes. Repeated rows stay; an empty table gives none."""
    return media.select("doc_id", "n_bytes", "media").mapInArrow(
        _features,
        "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string",
    )


def text_media(docs: DataFrame) -> DataFrame:
    """Every text stored as pictures and read back: the columns of
    ``media_features``.

    A null text is empty; equal texts have equal values; a very long text is a
    sequence of pictures, worked on a bounded lot at a time; repeated rows stay
    repeated; columns of other names are ignored; an empty table gives no
    rows."""
    return media_features(store_media(docs))

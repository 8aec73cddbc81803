"""TIFF media columns: an image-directory walker with its decoders, and a writer.

``decode_tiff`` turns a binary column into one row per page.  It follows the chain of
image directories in either byte order, gathers strips or tiles, undoes PackBits, LZW or
deflate, undoes horizontal differencing, and gives the plain samples row by row.

Defined cases: a null or damaged file gives one row with page -1 and the reason in
``error``; a damaged page (bytes that end early, codes out of range, sizes that the stored
bytes cannot fill, layouts that are not read) gives a row with its number and the reason; a
directory chain that loops ends where it meets itself; repeated files give repeated rows;
an empty table gives an empty result; samples of separate planes are put side by side.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from snapdelta.llm.words import releasing

NONE, LZW, DEFLATE, DEFLATE_OLD, PACKBITS = 1, 5, 8, 32946, 32773
# Sizes of the field types, and the tags that are read.
TYPE_SIZE = {1: 1, 2: 1, 3: 2, 4: 4, 5: 8, 6: 1, 7: 1, 8: 2, 9: 4, 10: 8, 11: 4, 12: 8}
WIDTH, HEIGHT, BITS, COMPRESSION, PHOTOMETRIC = 256, 257, 258, 259, 262
FILL_ORDER, STRIP_OFFSETS, SAMPLES, STRIP_ROWS, STRIP_BYTES, PLANAR = 266, 273, 277, 278, 279, 284
PREDICTOR, TILE_WIDTH, TILE_HEIGHT, TILE_OFFSETS, TILE_BYTES = 317, 322, 323, 324, 325
#: Bytes that one stored byte can stand for at most in any of the codings (LZW: a code of 12 bits for 4,096 bytes).
EXPANSION = 4096


class TiffError(ValueError):
    pass


def unpack_bits(data: bytes, need: int) -> bytes:
    out, i, n, size = [], 0, len(data), 0
    while i < n and size < need:
        head = data[i]
        if head < 128:
            out.append(data[i + 1 : i + 2 + head])
            i += head + 2
        elif head > 128:
            out.append(data[i + 1 : i + 2] * (257 - head))
            i += 2
        else:
            i += 1
            continue
        size += len(out[-1])
    return b"".join(out)


def pack_bits(rows: np.ndarray) -> bytes:
    """Each row on its own, as the format asks: a run for a constant row, else literal packets."""
    width = rows.shape[1]
    constant = (rows == rows[:, :1]).all(axis=1)
    if width <= 128 and not constant.any():
        return np.concatenate([np.full((len(rows), 1), width - 1, dtype=np.uint8), rows], axis=1).tobytes()
    out = []
    for row, same in zip(rows, constant):
        for a in range(0, width, 128):
            part = row[a : a + 128]
            out.append(bytes([257 - len(part), part[0]]) if same and len(part) > 1 else bytes([len(part) - 1]) + part.tobytes())
    return b"".join(out)


CLEAR, END, FIRST = 256, 257, 258
#: Entries of the string table; a writer clears it one entry before it is full.
TABLE = 4095
#: Codes that are read ahead of the table's growth.
AHEAD = 4096


def code_widths(start: int, count: int) -> np.ndarray:
    """Bits of the codes ``start``.. after a clear: the width grows one code early."""
    place = np.arange(start, start + count)
    return 9 + (place >= 511 - END) + (place >= 1023 - END) + (place >= 2047 - END)


def read_codes(data: np.ndarray, at: int, start: int) -> tuple[np.ndarray, np.ndarray]:
    """The next codes from bit ``at`` (high bits first), as if the table went on growing, and the bits where they end."""
    widths = code_widths(start, AHEAD)
    ends = at + np.cumsum(widths)
    whole = int(np.searchsorted(ends, 8 * (len(data) - 3), side="right"))
    widths, ends = widths[:whole], ends[:whole]
    first = ends - widths
    byte = first >> 3
    held = (data[byte].astype(np.int64) << 16) | (data[byte + 1].astype(np.int64) << 8) | data[byte + 2]
    return (held >> (24 - (first & 7) - widths)) & ((1 << widths) - 1), ends


def lzw_decode(data: bytes, need: int) -> bytes:
    """Codes are cut out for a stretch of the table at once; their strings are then put together one by one."""
    raw = np.frombuffer(data + b"\x00\x00\x00", dtype=np.uint8)
    single = [bytes([i]) for i in range(256)] + [b"", b""]
    out, size, at, start = [], 0, 0, 0
    table, last = list(single), None
    while size < need:
        codes, ends = read_codes(raw, at, start)
        if not len(codes):
            break
        stop = np.flatnonzero((codes == CLEAR) | (codes == END))
        take = int(stop[0]) if len(stop) else len(codes)
        for code in codes[:take].tolist():
            if code < len(table):
                entry = table[code]
            elif code == len(table) and last is not None:
                entry = last + last[:1]
            else:
                raise TiffError("LZW code out of range")
            if last is not None:
                table.append(last + entry[:1])
            out.append(entry)
            size += len(entry)
            last = entry
        if take == len(codes):
            at, start = int(ends[-1]), start + take
            continue
        if codes[take] == END:
            break
        at, start, table, last = int(ends[take]), 0, list(single), None
    return b"".join(out)


def lzw_encode(data: bytes) -> bytes:
    codes, widths = [np.array([CLEAR])], [np.array([9])]
    own: list[int] = []
    table: dict[int, int] = {}
    code, prefix = FIRST, -1

    def close(mark: int) -> None:
        own.append(mark)
        codes.append(np.array(own))
        widths.append(code_widths(0, len(own)))
        own.clear()

    for byte in data:
        if prefix < 0:
            prefix = byte
            continue
        key = prefix << 8 | byte
        known = table.get(key)
        if known is not None:
            prefix = known
            continue
        own.append(prefix)
        table[key] = code
        code += 1
        prefix = byte
        if code == TABLE:
            close(CLEAR)
            table, code = {}, FIRST
    if prefix >= 0:
        own.append(prefix)
    close(END)
    return _packed(np.concatenate(codes), np.concatenate(widths))


def _packed(codes: np.ndarray, widths: np.ndarray) -> bytes:
    """Codes one after another, high bits first."""
    out, rest = [], np.zeros(0, dtype=np.uint8)
    for k in range(0, len(codes), 1 << 16):
        code, width = codes[k : k + (1 << 16), None], widths[k : k + (1 << 16), None]
        place = np.arange(12)
        bits = ((code >> np.maximum(width - 1 - place, 0)) & 1).astype(np.uint8)[place < width]
        bits = np.concatenate([rest, bits])
        whole = len(bits) // 8 * 8
        out.append(np.packbits(bits[:whole]).tobytes())
        rest = bits[whole:]
    return b"".join(out) + np.packbits(rest).tobytes()


def _inflate(data: bytes, need: int) -> bytes:
    return zlib.decompressobj().decompress(data, need)


def _plain(data: bytes, need: int) -> bytes:
    return data[:need]


#: Each takes the stored bytes and the number of bytes that are wanted; none makes much more than that.
DECODERS = {NONE: _plain, LZW: lzw_decode, DEFLATE: _inflate, DEFLATE_OLD: _inflate, PACKBITS: unpack_bits}


def directories(data: bytes) -> Iterator[dict[int, tuple[int, ...]]]:
    """Tag values of each image directory along the chain."""
    if data[:2] not in (b"II", b"MM") or len(data) < 8:
        raise TiffError("no TIFF header")
    order = "<" if data[:2] == b"II" else ">"
    magic, at = struct.unpack_from(order + "HI", data, 2)
    if magic != 42:
        raise TiffError(f"magic number {magic}")
    seen = set()
    formats = {1: "B", 3: "H", 4: "I", 6: "b", 7: "B", 8: "h", 9: "i"}
    while at and at not in seen:
        seen.add(at)
        if at + 2 > len(data):
            raise TiffError("directory outside the file")
        (count,) = struct.unpack_from(order + "H", data, at)
        if at + 2 + 12 * count + 4 > len(data):
            raise TiffError("directory cut off")
        tags = {}
        for i in range(count):
            entry = at + 2 + 12 * i
            tag, kind, n = struct.unpack_from(order + "HHI", data, entry)
            if kind not in formats:
                continue
            size = TYPE_SIZE[kind] * n
            where = entry + 8 if size <= 4 else struct.unpack_from(order + "I", data, entry + 8)[0]
            if where + size > len(data):
                raise TiffError(f"values of tag {tag} outside the file")
            tags[tag] = struct.unpack_from(f"{order}{n}{formats[kind]}", data, where)
        tags["order"] = order
        yield tags
        (at,) = struct.unpack_from(order + "I", data, at + 2 + 12 * count)


def page_samples(data: bytes, tags: dict) -> np.ndarray:
    """Samples of a page: [height, width, samples], undone strip by strip or tile by tile."""
    one = lambda tag, default=None: tags[tag][0] if tag in tags else default
    width, height, samples = one(WIDTH), one(HEIGHT), one(SAMPLES, 1)
    if not width or not height:
        raise TiffError("page without size")
    bits = set(tags.get(BITS, (1,)))
    if not bits <= {8} and not bits <= {16}:
        raise TiffError(f"bits per sample {sorted(bits)}")
    kind = np.dtype(np.uint8) if bits == {8} else np.dtype(tags["order"] + "u2")
    decode = DECODERS.get(one(COMPRESSION, NONE))
    if decode is None:
        raise TiffError(f"compression {one(COMPRESSION)}")
    if one(FILL_ORDER, 1) != 1:
        raise TiffError(f"fill order {one(FILL_ORDER)}")
    if one(PREDICTOR, 1) not in (1, 2):
        raise TiffError(f"predictor {one(PREDICTOR)}")
    if one(PLANAR, 1) not in (1, 2):
        raise TiffError(f"planar configuration {one(PLANAR)}")
    tiled = TILE_OFFSETS in tags
    if tiled:
        across, down = one(TILE_WIDTH), one(TILE_HEIGHT)
        offsets, sizes = tags[TILE_OFFSETS], tags.get(TILE_BYTES, ())
    else:
        across, down = width, min(one(STRIP_ROWS, height), height)
        offsets, sizes = tags.get(STRIP_OFFSETS, ()), tags.get(STRIP_BYTES, ())
    if not across or not down or not samples or not offsets or len(offsets) != len(sizes):
        raise TiffError("no strips or tiles")
    # With separate planes, every sample has strips or tiles of its own, one plane after another.
    planes, depth = (samples, 1) if one(PLANAR, 1) == 2 else (1, samples)
    columns, blocks_down = -(-width // across), -(-height // down)
    if len(offsets) < planes * columns * blocks_down:
        raise TiffError("strips or tiles missing")
    blocks = []
    for k in range(planes * columns * blocks_down):
        top = (k % (columns * blocks_down) // columns) * down
        rows = down if tiled else min(down, height - top)
        need = rows * across * depth * kind.itemsize
        if offsets[k] + sizes[k] > len(data):
            raise TiffError("strip or tile outside the file")
        if need > EXPANSION * max(1, sizes[k]):
            raise TiffError("strip or tile too short")
        raw = decode(data[offsets[k] : offsets[k] + sizes[k]], need)
        if len(raw) < need:
            raise TiffError("strip or tile too short")
        block = np.frombuffer(raw, dtype=kind, count=rows * across * depth).reshape(rows, across, depth)
        if one(PREDICTOR, 1) == 2:
            block = np.cumsum(block, axis=1, dtype=kind.newbyteorder("="))
        blocks.append(block)
    # The page is set up once all of it is known to be there: sizes in a damaged directory may be anything.
    out = np.zeros((height, width, samples), dtype=kind)
    for k, block in enumerate(blocks):
        plane, place = divmod(k, columns * blocks_down)
        top, left = (place // columns) * down, (place % columns) * across
        out[top : top + down, left : left + across, plane * depth : (plane + 1) * depth] = block[: height - top, : width - left]
    return out


def read_pages(data: bytes) -> Iterator[tuple[int, dict, np.ndarray | None, str | None]]:
    """(page, tags, samples, error); a file without a readable header gives page -1."""
    page = 0
    try:
        for tags in directories(data):
            try:
                yield page, tags, page_samples(data, tags), None
            except (TiffError, zlib.error, struct.error, KeyError, ValueError, OverflowError) as e:
                yield page, tags, None, f"{type(e).__name__}: {e}"
            page += 1
    except (TiffError, struct.error) as e:
        yield (page if page else -1), {}, None, f"{type(e).__name__}: {e}"


def page_bytes(samples: np.ndarray, at: int, compression: int, predictor: int, tile: tuple[int, int] | None, strip_rows: int, order: str) -> tuple[bytes, int, int]:
    """A page of 8-bit grey samples for file offset ``at``: its bytes, its directory's offset and its link's."""
    height, width = samples.shape
    blocks = [samples[top : top + strip_rows] for top in range(0, height, strip_rows)]
    if tile:
        across, down = tile
        padded = np.zeros((-(-height // down) * down, -(-width // across) * across), dtype=np.uint8)
        padded[:height, :width] = samples
        blocks = [padded[top : top + down, left : left + across] for top in range(0, height, down) for left in range(0, width, across)]
    coded = []
    for block in blocks:
        if predictor == 2:
            block = np.diff(block, axis=1, prepend=np.uint8(0))
        if compression == PACKBITS:
            coded.append(pack_bits(block))
        else:
            raw = block.tobytes()
            coded.append(raw if compression == NONE else lzw_encode(raw) if compression == LZW else zlib.compress(raw, 6))
    body = b"".join(coded)
    body += b"\x00" * (len(body) % 2)
    sizes = [len(c) for c in coded]
    starts = [at]
    for size in sizes[:-1]:
        starts.append(starts[-1] + size)
    fields = [(WIDTH, 4, [width]), (HEIGHT, 4, [height]), (BITS, 3, [8]), (COMPRESSION, 3, [compression]), (PHOTOMETRIC, 3, [1]), (SAMPLES, 3, [1])]
    if tile:
        fields += [(TILE_WIDTH, 4, [tile[0]]), (TILE_HEIGHT, 4, [tile[1]]), (TILE_OFFSETS, 4, starts), (TILE_BYTES, 4, sizes)]
    else:
        fields += [(STRIP_OFFSETS, 4, starts), (STRIP_ROWS, 4, [strip_rows]), (STRIP_BYTES, 4, sizes)]
    if predictor != 1:
        fields.append((PREDICTOR, 3, [predictor]))
    directory = at + len(body)
    link = directory + 2 + 12 * len(fields)
    table, extra = struct.pack(order + "H", len(fields)), b""
    for tag, kind, values in sorted(fields):
        raw = struct.pack(f"{order}{len(values)}{'H' if kind == 3 else 'I'}", *values)
        where = raw.ljust(4, b"\x00")
        if len(raw) > 4:
            where = struct.pack(order + "I", link + 4 + len(extra))
            extra += raw
        table += struct.pack(order + "HHI", tag, kind, len(values)) + where
    whole = body + table + b"\x00" * 4 + extra
    return whole + b"\x00" * (len(whole) % 2), directory, link


def write_tiff(pages: list[np.ndarray], compression: int = DEFLATE, predictor: int = 1, tile: tuple[int, int] | None = None, strip_rows: int = 24, order: str = "<") -> bytes:
    """A file of grey 8-bit pages whose directories are chained in page order."""
    out = bytearray((b"II" if order == "<" else b"MM") + struct.pack(order + "HI", 42, 0))
    last = 4
    for samples in pages:
        page, directory, link = page_bytes(samples, len(out), compression, predictor, tile, strip_rows, order)
        out += page
        struct.pack_into(order + "I", out, last, directory)
        last = link
    return bytes(out)


PAGES = "page int, width int, height int, samples int, bits int, compression int, predictor int, pixels binary, error string"
_PAGES = [("page", pa.int32()), ("width", pa.int32()), ("height", pa.int32()), ("samples", pa.int32()), ("bits", pa.int32()), ("compression", pa.int32()), ("predictor", pa.int32()), ("pixels", pa.binary()), ("error", pa.string())]
_FLUSH = 16 << 20


def _decode_batches(column: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            kept = [c for c in batch.schema.names if c != column]
            schema = pa.schema([batch.schema.field(c) for c in kept] + [pa.field(*f) for f in _PAGES])

            def flush(owners: list, rows: list) -> pa.RecordBatch:
                own = batch.select(kept).take(pa.array(owners, type=pa.int64()))
                return pa.RecordBatch.from_arrays([*own.columns, *(pa.array(c, type=f[1]) for c, f in zip(zip(*rows), _PAGES))], schema=schema)

            owners, rows, size = [], [], 0
            for i, data in enumerate(batch.column(column)):
                data = data.as_py()
                found = read_pages(data) if data is not None else [(-1, {}, None, "null")]
                for page, tags, samples, error in found:
                    one = lambda tag, default=None: tags[tag][0] if tag in tags else default
                    pixels = None if samples is None else samples.tobytes()
                    rows.append((page, one(WIDTH), one(HEIGHT), one(SAMPLES, 1), one(BITS, 1), one(COMPRESSION, 1), one(PREDICTOR, 1), pixels, error))
                    owners.append(i)
                    size += len(pixels or b"")
                    if size > _FLUSH:
                        yield flush(owners, rows)
                        owners, rows, size = [], [], 0
            if rows:
                yield flush(owners, rows)

    return run


def decode_tiff(df: DataFrame, column: str = "media") -> DataFrame:
    """One row per page in page order; the other columns are repeated, the binary column goes.

    Input columns with the name of an output column are dropped.
    """
    names = {f[0] for f in _PAGES}
    df = df.drop(*[c for c in df.columns if c.lower() in names and c != column])
    kept = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema if f.name != column)
    return df.mapInArrow(releasing(_decode_batches(column)), f"{kept}, {PAGES}" if kept else PAGES)


UNIT = 576
PAGE_WIDTH, PAGE_ROWS = 24, 1536


def payload_of(text: str | None) -> bytes:
    data = (text or "").encode("utf-8")
    return data + b"\xff" * (max(1, -(-len(data) // UNIT)) * UNIT - len(data))


def store_payload(payload: bytes) -> bytes:
    """Pages of 24 columns; layout, byte order and coding follow from the payload's checksum."""
    check = zlib.crc32(payload)
    rows = np.frombuffer(payload, dtype=np.uint8).reshape(-1, PAGE_WIDTH)
    coding = (PACKBITS, DEFLATE, LZW)[check % 3]
    predictor = 2 if coding != PACKBITS and (check // 3) % 2 else 1
    tile = (32, 64) if (check // 6) % 2 else None
    order = "<" if (check // 12) % 2 else ">"
    return write_tiff([rows[k : k + PAGE_ROWS] for k in range(0, len(rows), PAGE_ROWS)], coding, predictor, tile, 96, order)


_STORED = pa.schema([("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("media", pa.binary())])


def _store_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        rows, size = [], 0
        for doc, text in zip(batch.column(0).to_pylist(), batch.column(1)):
            text = text.as_py()
            rows.append((doc, len((text or "").encode("utf-8")), store_payload(payload_of(text))))
            size += len(rows[-1][2])
            if size > _FLUSH:
                yield pa.RecordBatch.from_arrays([pa.array(c, type=f.type) for c, f in zip(zip(*rows), _STORED)], schema=_STORED)
                rows, size = [], 0
        if rows:
            yield pa.RecordBatch.from_arrays([pa.array(c, type=f.type) for c, f in zip(zip(*rows), _STORED)], schema=_STORED)


def store_texts(docs: DataFrame) -> DataFrame:
    """(doc_id, n_bytes, media): every text as a TIFF file."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(releasing(_store_batches), "doc_id long, n_bytes long, media binary")


DIGEST = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"
_DIGEST = pa.schema([("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("payload_bytes", pa.int64()), ("payload_sha256", pa.string()), ("tail_crc32", pa.int64()), ("media_bytes", pa.int64()), ("media_sha256", pa.string()), ("feature", pa.string())])


def _digest_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Fold the pages of a file, which follow one another, into its digests and features."""
    state = None

    def row(s):
        feature = f"pages={s['pages']};sum={s['sum']};hist=" + ",".join(map(str, s["hist"].tolist()))
        return (s["doc"], s["n"], s["size"], s["sha"].hexdigest(), zlib.crc32(s["tail"]), s["media_bytes"], s["media_sha256"], feature)

    for batch in batches:
        done = []
        values = [batch.column(c).to_pylist() for c in ("doc_id", "n_bytes", "media_bytes", "media_sha256", "page", "pixels", "error")]
        for doc, n, media_bytes, media_sha, page, pixels, error in zip(*values):
            if error is not None:
                raise TiffError(f"document {doc}, page {page}: {error}")
            if page == 0:
                if state:
                    done.append(row(state))
                state = {"doc": doc, "n": n, "media_bytes": media_bytes, "media_sha256": media_sha, "sha": hashlib.sha256(), "size": 0, "tail": b"", "pages": 0, "sum": 0, "hist": np.zeros(8, dtype=np.int64)}
            state["sha"].update(pixels)
            state["size"] += len(pixels)
            state["tail"] = pixels[-32:]
            state["pages"] += 1
            seen = np.bincount(np.frombuffer(pixels, dtype=np.uint8), minlength=256)
            state["sum"] += int(seen @ np.arange(256))
            state["hist"] += seen.reshape(8, 32).sum(axis=1)
        if done:
            yield pa.RecordBatch.from_arrays([pa.array(c, type=f.type) for c, f in zip(zip(*done), _DIGEST)], schema=_DIGEST)
    if state:
        yield pa.RecordBatch.from_arrays([pa.array([v], type=f.type) for v, f in zip(row(state), _DIGEST)], schema=_DIGEST)


def media_digests(docs: DataFrame) -> DataFrame:
    """Store every text as TIFF, decode the stored bytes page by page, and digest what came back."""
    stored = store_texts(docs).withColumns({"media_bytes": F.length("media").cast("long"), "media_sha256": F.sha2("media", 256)})
    return decode_tiff(stored).mapInArrow(releasing(_digest_batches), DIGEST)

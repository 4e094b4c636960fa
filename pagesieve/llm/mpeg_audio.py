"""MPEG audio columns (operator 1): store bytes as an MPEG stream, parse streams to exact features.

``store`` lays a payload out as 576 bytes a frame in MPEG-2 Layer III frames (mono,
16 kHz, 144 kbit/s, CRC), each a silent granule of 576 samples with the payload as its
ancillary bytes, so one byte stands for one sample. An ID3v2 tag holds the number
of bytes before padding, and the first frame holds a variable-bitrate table.

``parse`` reads any MPEG-1, 2 or 2.5 stream of Layers I to III: it skips and parses tags,
follows frame headers, searches for the next trustworthy header where they break off,
verifies checksums (Layers I and III), reads the variable-bitrate table, and gives the exact
duration in samples and the offset of every frame.

Defined cases: a null text counts as empty; an empty payload is one frame of bytes 255;
media that are null, empty or hold no frame give zero frames and no error; equal bytes
give equal results; texts of any length are stored whole; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pagesieve.llm.packing import small_batches

UNIT, PAD = 576, 255
#: Fixed values of the format: kbit/s by (version 1 or 2, layer), Hz by version, samples by (version, layer), side information bytes by (version 1, mono).
KBITS = {
    (1, 1): (0, 32, 64, 96, 128, 160, 192, 224, 256, 288, 320, 352, 384, 416, 448),
    (1, 2): (0, 32, 48, 56, 64, 80, 96, 112, 128, 160, 192, 224, 256, 320, 384),
    (1, 3): (0, 32, 40, 48, 56, 64, 80, 96, 112, 128, 160, 192, 224, 256, 320),
    (2, 1): (0, 32, 48, 56, 64, 80, 96, 112, 128, 144, 160, 176, 192, 224, 256),
    (2, 2): (0, 8, 16, 24, 32, 40, 48, 56, 64, 80, 96, 112, 128, 144, 160),
    (2, 3): (0, 8, 16, 24, 32, 40, 48, 56, 64, 80, 96, 112, 128, 144, 160),
}
HERTZ = {"1": (44100, 48000, 32000), "2": (22050, 24000, 16000), "2.5": (11025, 12000, 8000)}
SAMPLES = {(1, 1): 384, (1, 2): 1152, (1, 3): 1152, (2, 1): 384, (2, 2): 1152, (2, 3): 576}
SIDE = {(True, True): 17, (True, False): 32, (False, True): 9, (False, False): 17}
VERSIONS = {0: "2.5", 2: "2", 3: "1"}
CRC_START, CRC_POLY = 0xFFFF, 0x8005


def _crc_table():
    import numpy as np

    table = np.arange(256, dtype=np.uint32) << 8
    for _ in range(8):
        table = np.where(table & 0x8000, (table << 1) ^ CRC_POLY, table << 1) & 0xFFFF
    return table


def crc16(rows):
    """CRC of each row of a byte matrix, all rows at once."""
    import numpy as np

    table = _crc_table()
    crc = np.full(len(rows), CRC_START, dtype=np.uint32)
    for k in range(rows.shape[1]):
        crc = ((crc << 8) & 0xFFFF) ^ table[(crc >> 8) ^ rows[:, k]]
    return crc


def header(h: bytes) -> dict | None:
    """What the four bytes of a frame header say; None if they can't be one."""
    if len(h) < 4 or h[0] != 0xFF or h[1] & 0xE0 != 0xE0:
        return None
    version, layer = VERSIONS.get(h[1] >> 3 & 3), 4 - (h[1] >> 1 & 3)
    rate, hertz = h[2] >> 4, h[2] >> 2 & 3
    if version is None or layer == 4 or rate in (0, 15) or hertz == 3 or h[3] & 3 == 2:
        return None
    kind = (1 if version == "1" else 2, layer)
    kbits, hz, padding, mono = KBITS[kind][rate], HERTZ[version][hertz], h[2] >> 1 & 1, h[3] >> 6 == 3
    samples = SAMPLES[kind]
    size = (12000 * kbits // hz + padding) * 4 if layer == 1 else samples * 125 * kbits // hz + padding
    return {"version": version, "layer": layer, "kbits": kbits, "hz": hz, "mono": mono, "crc": not h[1] & 1, "samples": samples, "size": size, "mode": h[3] >> 4}


def _covered(head: dict) -> int | None:
    """Bytes after the CRC that it covers; None where that isn't known without decoding."""
    if head["layer"] == 3:
        return SIDE[head["version"] == "1", head["mono"]]
    if head["layer"] == 1:
        bound = 4 * ((head["mode"] & 3) + 1) if head["mode"] >> 2 == 1 else 32
        return 16 if head["mono"] else (2 * bound + 32 - bound) // 2
    return None


def _syncsafe(b: bytes) -> int:
    return b[0] << 21 | b[1] << 14 | b[2] << 7 | b[3]


def _text_frames(body: bytes, major: int) -> dict[str, str]:
    """Text frames of an ID3v2 tag of version 2.2, 2.3 or 2.4."""
    found, p, head = {}, 0, 6 if major == 2 else 10
    while p + head <= len(body) and body[p : p + head - (3 if major == 2 else 6)].isalnum():
        name = body[p : p + (3 if major == 2 else 4)].decode("latin1")
        n = int.from_bytes(body[p + 3 : p + 6], "big") if major == 2 else _syncsafe(body[p + 4 : p + 8]) if major >= 4 else int.from_bytes(body[p + 4 : p + 8], "big")
        if n <= 0 or p + head + n > len(body):
            break
        value = body[p + head : p + head + n]
        if major >= 4 and body[p + 9] & 2:
            value = value.replace(b"\xff\0", b"\xff")
        if name[0] == "T" and value[0] < 4:
            text = value[1:].decode(("latin1", "utf-16", "utf-16-be", "utf-8")[value[0]], "replace")
            label, _, rest = text.partition("\0") if name in ("TXXX", "TXX") else (name, "", text)
            found[label] = rest.lstrip("\ufeff").rstrip("\0")
        p += head + n
    return found


def _leading_tags(media: bytes) -> tuple[int, dict[str, str]]:
    """Where ID3v2 tags end, and their text frames; unsynchronised tags and extended headers are undone."""
    at, found = 0, {}
    while media[at : at + 3] == b"ID3" and len(media) >= at + 10 and max(media[at + 6 : at + 10]) < 128:
        major, flags, size = media[at + 3], media[at + 5], _syncsafe(media[at + 6 : at + 10])
        end = min(at + 10 + size, len(media))
        body = media[at + 10 : end]
        if flags & 0x80 and major < 4:
            body = body.replace(b"\xff\0", b"\xff")
        if flags & 0x40 and major >= 3 and len(body) >= 4:
            body = body[_syncsafe(body[:4]) if major >= 4 else 4 + int.from_bytes(body[:4], "big") :]
        if not (major == 2 and flags & 0x40):  # a compressed tag of the first version has no defined form
            found |= _text_frames(body, major)
        at = end + 10 * (flags >> 4 & 1)
    return min(at, len(media)), found


def _trailing_tag(media: bytes, start: int) -> tuple[int, dict[str, str]]:
    if len(media) - start >= 128 and media[-128:-125] == b"TAG":
        return len(media) - 128, {"title": media[-125:-95].split(b"\0")[0].decode("latin1").strip()}
    return len(media), {}


def _fits(a: dict, b: dict | None) -> bool:
    return b is not None and (a["version"], a["layer"], a["hz"]) == (b["version"], b["layer"], b["hz"])


def _trusted(media: bytes, at: int, end: int, like: dict | None) -> dict | None:
    """The header at ``at`` if what follows bears it out: the next header, the end, or else its own checksum."""
    head = header(media[at : at + 4])
    if head is None or at + head["size"] > end or like and not _fits(like, head):
        return None
    after = at + head["size"]
    if after == end or _fits(head, header(media[after : after + 4])):
        return head
    return head if like and head["crc"] and _crc_fails(media, [at], head)[0] == 0 else None


def _crc_fails(media: bytes, offsets, head: dict) -> tuple[int, int]:
    """Frames whose checksum is wrong, and frames checked."""
    import numpy as np

    n = _covered(head)
    if not head["crc"] or n is None or head["size"] < 6 + n:
        return 0, 0
    view = np.frombuffer(media, np.uint8)
    rows = view[np.asarray(offsets, dtype=np.int64)[:, None] + np.r_[2:4, 6 : 6 + n][None, :]]
    told = view[np.asarray(offsets, dtype=np.int64)[:, None] + np.array([4, 5])[None, :]].astype(np.uint32)
    return int((crc16(rows) != (told[:, 0] << 8 | told[:, 1])).sum()), len(rows)


def _vbr_table(media: bytes, at: int, head: dict) -> dict | None:
    if head["layer"] != 3:
        return None
    p = at + 4 + SIDE[head["version"] == "1", head["mono"]]
    for q in (p, p + 2):  # writers differ on whether a CRC moves it
        if media[q : q + 4] in (b"Xing", b"Info"):
            flags, r, found = int.from_bytes(media[q + 4 : q + 8], "big"), q + 8, {"frames": None, "bytes": None, "toc": None}
            for bit, name in ((1, "frames"), (2, "bytes")):
                if flags & bit:
                    found[name], r = int.from_bytes(media[r : r + 4], "big"), r + 4
            if flags & 4:
                found["toc"] = list(media[r : r + 100])
            return found
    if media[at + 36 : at + 40] == b"VBRI":
        number = lambda i, n: int.from_bytes(media[at + i : at + i + n], "big")
        entries, scale, width = number(54, 2), number(56, 2), number(58, 2)
        there = width in (1, 2, 3, 4) and at + 62 + entries * width <= len(media)
        return {"frames": number(50, 4), "bytes": number(46, 4), "toc": [scale * number(62 + k * width, width) for k in range(entries)] if there else None}
    return None


def parse(media: bytes | None) -> dict:
    """Everything that ``parse_media`` reports of one stream; ``offsets`` are of audio frames, the table's frame left out."""
    import numpy as np

    media = media or b""
    start, tags = _leading_tags(media)
    end, last = _trailing_tag(media, start)
    out = {"tags": tags | last, "version": None, "layer": None, "hz": 0, "frames": 0, "samples": 0, "crc_checked": 0, "crc_bad": 0, "resyncs": 0, "junk_bytes": 0, "vbr_frames": None, "vbr_bytes": None, "vbr_toc": None, "kbits": 0, "offsets": np.zeros(0, np.int64), "sizes": np.zeros(0, np.int64)}
    view, at, like, marks, offsets, sizes, rates = np.frombuffer(media, np.uint8), start, None, None, [], [], {}
    while at + 4 <= end:
        head = _trusted(media, at, end, like)
        if head is None:
            if marks is None:  # where a header could begin, looked up once
                marks = np.flatnonzero((view[:-1] == 0xFF) & (view[1:] >= 0xE0))
            skipped = end - at
            for q in marks[np.searchsorted(marks, at + 1) : np.searchsorted(marks, end - 1)].tolist():
                if (head := _trusted(media, q, end, like)) is not None:
                    skipped = q - at
                    break
            out["junk_bytes"] += skipped
            if head is None:
                at = end
                break
            out["resyncs"] += 1
            at += skipped
        # as many frames as follow with this very header, at once; the one after them is looked at anew
        size = head["size"]
        most = (end - at) // size
        same = (view[at : at + most * size].reshape(most, size)[:, :4] == view[at : at + 4]).all(axis=1)
        run = most if same.all() else int(np.argmin(same))
        taken = run
        here = at + size * np.arange(run, dtype=np.int64)
        if like is None:
            out |= {"version": head["version"], "layer": head["layer"], "hz": head["hz"]}
            if (table := _vbr_table(media, at, head)) is not None:
                out |= {"vbr_frames": table["frames"], "vbr_bytes": table["bytes"], "vbr_toc": table["toc"]}
                here, run = here[1:], run - 1
        like = like or head
        if run:
            bad, checked = _crc_fails(media, here, head)
            out["crc_bad"] += bad
            out["crc_checked"] += checked
            out["samples"] += run * head["samples"]
            rates[head["kbits"]] = rates.get(head["kbits"], 0) + run
            offsets.append(here)
            sizes.append(np.full(run, size, dtype=np.int64))
        at += size * taken
        out["frames"] += run
    if at < end:
        out["junk_bytes"] += end - at
    if offsets:
        out["offsets"], out["sizes"] = np.concatenate(offsets), np.concatenate(sizes)
        out["kbits"] = round(sum(k * n for k, n in rates.items()) / sum(rates.values()))
    return out


def encode(body: bytes) -> bytes:
    """A stream that holds ``body`` and PAD up to a positive multiple of UNIT."""
    import numpy as np

    frames = max(1, -(-len(body) // UNIT))
    version_bits, layer_bits, rate, hertz = 2, 1, KBITS[2, 3].index(144), HERTZ["2"].index(16000)
    head = bytes([0xFF, 0xE0 | version_bits << 3 | layer_bits << 1, rate << 4 | hertz << 2, 0xC0])
    size, side = header(head)["size"], SIDE[False, True]
    covered = np.frombuffer(head[2:4] + bytes(side), np.uint8).reshape(1, -1)
    lead = head + int(crc16(covered)[0]).to_bytes(2, "big") + bytes(side)
    laid = np.zeros((frames + 1, size), np.uint8)
    laid[:, : len(lead)] = np.frombuffer(lead, np.uint8)
    payload = np.full(frames * UNIT, PAD, np.uint8)
    payload[: len(body)] = np.frombuffer(body, np.uint8)
    laid[1:, len(lead) : len(lead) + UNIT] = payload.reshape(frames, UNIT)
    # the table stands where main data would
    toc = bytes(256 * k // 100 for k in range(100))
    table = b"Xing" + (7).to_bytes(4, "big") + frames.to_bytes(4, "big") + min(2**32 - 1, (frames + 1) * size).to_bytes(4, "big") + toc
    at = len(lead)
    laid[0, at : at + len(table)] = np.frombuffer(table, np.uint8)
    entry = b"\x03payload_bytes\0" + str(len(body)).encode()
    tag = b"TXXX" + _to_syncsafe(len(entry)) + b"\0\0" + entry
    return b"ID3\x04\0\0" + _to_syncsafe(len(tag)) + tag + laid.tobytes()


def _to_syncsafe(n: int) -> bytes:
    return bytes([n >> 21 & 127, n >> 14 & 127, n >> 7 & 127, n & 127])


def payload(media: bytes, parsed: dict) -> bytes:
    """The UNIT ancillary bytes of every frame that ``store`` made, in order."""
    import numpy as np

    at = 4 + 2 + SIDE[False, True]
    offsets = parsed["offsets"][parsed["sizes"] >= at + UNIT]
    if not len(offsets):
        return b""
    view = np.frombuffer(media, np.uint8)
    return np.lib.stride_tricks.sliding_window_view(view, UNIT)[offsets + at].tobytes()


def store(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_bytes, media: each whole text as a stream."""
    small_batches(docs.sparkSession)
    kind = docs.schema[id_col].dataType.simpleString()

    def each(batches):
        import pyarrow as pa

        for batch in batches:
            bodies = [b.as_py() or b"" for b in batch.column(1)]
            media = pa.array(map(encode, bodies), pa.binary())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(map(len, bodies), pa.int64()), media], ["doc_id", "n_bytes", "media"])

    rows = docs.select(F.col(id_col).alias("doc_id"), F.encode(F.col(text_col).cast("string"), "UTF-8").alias("body"))
    return rows.mapInArrow(each, f"doc_id {kind}, n_bytes long, media binary")


PARSED = (
    "tags map<string,string>, version string, layer int, hz int, kbits int, frames long, samples long, duration_s double, crc_checked long, crc_bad long, "
    "resyncs long, junk_bytes long, vbr_frames long, vbr_bytes long, vbr_toc array<int>, frame_offsets array<long>, payload binary"
)


def parse_media(rows: DataFrame, media_col: str = "media") -> DataFrame:
    """All columns of ``rows``, and those of PARSED; a column of theirs with one of these names is left out."""
    from pyspark.sql import types as T

    added = T._parse_datatype_string(PARSED)
    kept = [f for f in rows.schema.fields if f.name not in added.names]

    def each(batches):
        import pyarrow as pa

        types = [pa.map_(pa.string(), pa.string()), pa.string(), pa.int32(), pa.int32(), pa.int32(), *[pa.int64()] * 2, pa.float64(), *[pa.int64()] * 6, pa.list_(pa.int32()), pa.list_(pa.int64()), pa.binary()]
        for batch in batches:
            columns = [[] for _ in added.names]
            for value in batch.column(batch.schema.get_field_index(media_col)):
                media = value.as_py() or b""
                x = parse(media)
                x |= {"tags": list(x["tags"].items()), "duration_s": x["samples"] / x["hz"] if x["hz"] else 0.0, "frame_offsets": x["offsets"], "payload": payload(media, x)}
                for column, name in zip(columns, added.names, strict=True):
                    column.append(x[name])
            yield pa.RecordBatch.from_arrays([batch.column(f.name) for f in kept] + [pa.array(c, t) for c, t in zip(columns, types, strict=True)], [f.name for f in kept] + added.names)

    return rows.select(*(f.name for f in kept)).mapInArrow(each, T.StructType(kept + added.fields))


def digest(parsed: DataFrame) -> DataFrame:
    """The columns of ``store`` and ``parse_media`` as sums and digests."""
    last = F.substring("payload", -32, 32)
    offsets = F.sha2(F.encode(F.array_join(F.col("frame_offsets").cast("array<string>"), ","), "UTF-8"), 256)
    feature = F.concat_ws(
        ";", F.concat(F.lit("mpeg"), "version", F.lit(".layer"), "layer"), F.concat("hz", F.lit("hz")), F.concat("kbits", F.lit("kbps")), F.concat(F.lit("frames="), "frames"), F.concat(F.lit("samples="), "samples"),
        F.concat(F.lit("seconds="), "duration_s"), F.concat(F.lit("crc="), F.col("crc_checked") - F.col("crc_bad"), F.lit("/"), "crc_checked"), F.concat(F.lit("resyncs="), "resyncs"), F.concat(F.lit("vbr="), F.coalesce("vbr_frames", F.lit(0)), F.lit("/"), F.coalesce("vbr_bytes", F.lit(0))),
        F.concat(F.lit("offsets="), F.substring(offsets, 1, 16)), F.concat(F.lit("tagged="), F.coalesce(F.try_element_at("tags", F.lit("payload_bytes")), F.lit("")))
    )
    return parsed.select(
        "doc_id", "n_bytes", F.octet_length("payload").cast("long").alias("payload_bytes"), F.sha2("payload", 256).alias("payload_sha256"), F.crc32(last).alias("tail_crc32"),
        F.octet_length("media").cast("long").alias("media_bytes"), F.sha2("media", 256).alias("media_sha256"), feature.alias("feature"), "frames", "samples", "duration_s",
    )

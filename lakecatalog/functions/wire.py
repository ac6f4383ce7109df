"""Records as tagged fields: each has a number and a storage class, and nothing names its type."""

from __future__ import annotations

import struct
from collections.abc import Iterator

#: The number that stands for each storage class in a field's tag.
CLASSES = {"varint": 0, "fixed64": 1, "bytes": 2, "fixed32": 5}
NAMES = {v: k for k, v in CLASSES.items()}


def varint(n: int) -> bytes:
    n &= (1 << 64) - 1
    out = bytearray()
    while n > 127:
        out.append(n & 127 | 128)
        n >>= 7
    return bytes([*out, n])


def encode(values: list, classes: list[str]) -> bytes:
    """One record; null fields are left out, as every writer of such records does."""
    out = []
    for no, (v, kind) in enumerate(zip(values, classes), 1):
        if v is None:
            continue
        out.append(varint(no << 3 | CLASSES[kind]))
        if kind == "varint":
            out.append(varint(int(v)))
        elif kind == "bytes":
            raw = v if isinstance(v, bytes) else str(v).encode("utf-8", "surrogatepass")
            out += (varint(len(raw)), raw)
        else:
            out.append(struct.pack("<d" if kind == "fixed64" else "<f", v))
    return b"".join(out)


def fields(record: bytes) -> Iterator[tuple[int, str]]:
    """(number, class) of every field of a record, from its bytes alone; ValueError if it is none."""
    at = 0

    def number() -> int:
        nonlocal at
        out = shift = 0
        while True:
            if at >= len(record) or shift > 63:
                raise ValueError("a number is cut short")
            byte = record[at]
            at += 1
            out |= (byte & 127) << shift
            shift += 7
            if byte < 128:
                return out

    while at < len(record):
        tag = number()
        if tag & 7 not in NAMES or not tag >> 3:
            raise ValueError(f"no field has the tag {tag}")
        kind = NAMES[tag & 7]
        if kind == "varint":
            number()
        else:
            size = number() if kind == "bytes" else 8 if kind == "fixed64" else 4
            at += size
            if at > len(record):
                raise ValueError("a field is cut short")
        yield tag >> 3, kind

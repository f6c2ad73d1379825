"""The language-encoding pairs, and bytes read under an assumed or guessed encoding."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

ACCENTS = {
    "à": "a0", "á": "a1", "â": "a2", "ä": "a3", "ã": "a4", "å": "a8", "ç": "c6", "è": "e0", "é": "e1", "ê": "e2", "ë": "e3", "ì": "i0", "í": "i1", "î": "i2", "ï": "i3", "ñ": "n5",
    "ò": "o0", "ó": "o1", "ô": "o2", "ö": "o3", "ù": "u0", "ú": "u1", "û": "u2", "ü": "u3", "ß": "s9",
    "À": "A0", "Á": "A1", "Â": "A2", "Ä": "A3", "Ã": "A4", "Å": "A8", "Ç": "C6", "È": "E0", "É": "E1", "Ê": "E2", "Ë": "E3", "Ì": "I0", "Í": "I1", "Î": "I2", "Ï": "I3", "Ñ": "N5",
    "Ò": "O0", "Ó": "O1", "Ô": "O2", "Ö": "O3", "Ù": "U0", "Ú": "U1", "Û": "U2", "Ü": "U3",
}
UPPER_HALF = "".join(map(chr, range(0xC0, 0x100)))
LOWER_HALF = "".join(map(chr, range(0x80, 0xC0)))
#: encoding -> languages it is made for; ASCII-only English would be the same bytes in the single-byte ones
LANGUAGES = {"utf-8": "de en es fr", "iso-8859-1": "de es fr", "utf-16le": "de en es fr", "font8": "de es fr", "roman7": "de es fr"}
LANGUAGES = {e: ls.split() for e, ls in LANGUAGES.items()}
PAIRS = sorted(f"{lang}::{enc}" for enc, langs in LANGUAGES.items() for lang in langs)


def latin1(text: Column) -> Column:
    """ISO-8859-1 bytes; characters it lacks become question marks, where plain encode raises."""
    return F.encode(F.regexp_replace(text, r"[^\x{0}-\x{FF}]", "?"), "iso-8859-1")


def romanised(text: Column) -> Column:
    """Accented letters as base letter and digit, all in ASCII."""
    for letter, plain in ACCENTS.items():
        text = F.replace(text, F.lit(letter), F.lit(plain))
    return F.encode(F.regexp_replace(text, r"[^\x{0}-\x{7F}]", "?"), "us-ascii")


ENCODERS = {
    "utf-8": lambda t: F.encode(t, "utf-8"),
    "iso-8859-1": latin1,
    "utf-16le": lambda t: F.encode(t, "utf-16le"),
    "font8": lambda t: latin1(F.translate(t, UPPER_HALF, LOWER_HALF)),
    "roman7": romanised,
}


def encoded_docs(docs: DataFrame, encodings: list[str] | None = None) -> DataFrame:
    """(doc_id, lang, enc, pair, bytes): each document in the encodings of its language."""
    out = None
    for enc in encodings or LANGUAGES:
        part = docs.where(F.col("lang").isin(LANGUAGES[enc])).select("doc_id", "lang", F.lit(enc).alias("enc"), F.concat_ws("::", "lang", F.lit(enc)).alias("pair"), ENCODERS[enc](F.col("text")).alias("bytes"))
        out = part if out is None else out.unionByName(part)
    return out


def assume_utf8(data: Column) -> Column:
    """Text under the assumption of UTF-8, ill-formed parts replaced; plain decode would raise."""
    return F.make_valid_utf8(data.cast("string"))


def decode_as(data: Column, enc: Column) -> Column:
    """Text under an encoding that differs by row; unknown names are read as UTF-8."""
    single = F.decode(data, "iso-8859-1")
    return (
        F.when(enc == "iso-8859-1", single).when(enc == "utf-16le", F.decode(F.when(F.octet_length(data) % 2 == 1, F.substring(data, 1, F.octet_length(data) - 1)).otherwise(data), "utf-16le"))
        .when(enc == "font8", F.translate(single, LOWER_HALF, UPPER_HALF)).otherwise(assume_utf8(data))
    )


_HALVES = str.maketrans(LOWER_HALF, UPPER_HALF)


def read_as(data: bytes, encoding: str) -> str:
    """What :func:`decode_as` gives, for one value in a kernel."""
    if encoding == "utf-16le":
        return data[: len(data) // 2 * 2].decode("utf-16-le", "replace")
    if encoding in ("iso-8859-1", "font8"):
        text = data.decode("latin-1")
        return text if encoding == "iso-8859-1" else text.translate(_HALVES)
    return data.decode("utf-8", "replace")


_FONT = str.maketrans(UPPER_HALF, LOWER_HALF)
_ROMAN = str.maketrans(ACCENTS)


def encode_bytes(text: str, encoding: str) -> bytes:
    """What :data:`ENCODERS` give, for one value."""
    if encoding == "roman7":
        return text.translate(_ROMAN).encode("ascii", "replace")
    return text.translate(_FONT).encode("latin-1", "replace") if encoding == "font8" else text.encode("utf-16-le" if encoding == "utf-16le" else encoding, "replace")


def encode_with(text: Column, codec: str, errors: str = "replace") -> Column:
    """Bytes in any codec Python knows, for those the JVM functions don't offer."""

    def run(values: pa.Array) -> pa.Array:
        return pa.array([None if v is None else v.encode(codec, errors) for v in values.to_pylist()], pa.binary())

    return F.arrow_udf(run, "binary")(text)


def decode_with(data: Column, codec: str, errors: str = "replace") -> Column:
    def run(values: pa.Array) -> pa.Array:
        return pa.array([None if v is None else v.decode(codec, errors) for v in values.to_pylist()], pa.string())

    return F.arrow_udf(run, "string")(data)


def unicode_evidence(data: Column) -> Column:
    """What rules tell about Unicode: utf-8-bom, utf-16le, utf-16be, ascii, utf-8 or none.

    UTF-16 is tested first, by where zero bytes stand: such texts are often well-formed UTF-8 as well.
    """
    digits, n = F.hex(data), F.octet_length(data)
    even_zero = F.length(F.regexp_replace(F.regexp_replace(F.regexp_replace(digits, r"(..)(..)?", "$1"), r"(..)", "$1,"), r"(?!00)..,", "")) / 3
    odd_zero = F.length(F.regexp_replace(F.regexp_replace(F.regexp_replace(digits, r"(..)(..)?", "$2"), r"(..)", "$1,"), r"(?!00)..,", "")) / 3
    return (
        F.when(F.substring(digits, 1, 6) == "EFBBBF", "utf-8-bom").when(F.substring(digits, 1, 4) == "FFFE", "utf-16le").when(F.substring(digits, 1, 4) == "FEFF", "utf-16be")
        .when((n >= 2) & (odd_zero * 2 >= 0.7 * n) & (even_zero * 2 < 0.3 * n), "utf-16le").when((n >= 2) & (even_zero * 2 >= 0.7 * n) & (odd_zero * 2 < 0.3 * n), "utf-16be")
        .when(digits.rlike("^([0-7].)*$"), "ascii").when(F.is_valid_utf8(data.cast("string")), "utf-8").otherwise("none")
    )

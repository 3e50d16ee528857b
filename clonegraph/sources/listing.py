"""Assembly listings as a batch data source, and their blocks.

A listing names functions by ``name:`` at the start of a line; labels inside start with a dot. A block ends
at a jump, a return or before a label. Operands are normalised in three levels, mnemonics never.
"""

from __future__ import annotations

import re

from pyspark.sql.datasource import DataSource, DataSourceReader

JUMPS = re.compile(r"^(j\w+|ret\w*|loop\w*)$")
REGISTER = re.compile(r"^(r[a-d]x|e?[a-d]x|[a-d][lh]|[er]?(si|di|bp|sp)|r\d+[dwb]?)$")


def normalize_operand(text: str, level: str) -> str:
    """specific: width classes and shapes; type: REG, MEM, CONST, LABEL; root: OP."""
    if level == "none":
        return text
    if REGISTER.match(text):
        fine = "REG64" if text.startswith("r") else "REG32" if text.startswith("e") else "REG8" if text[-1] in "lh" else "REG16"
    elif text.startswith("["):
        fine = "MEM_" + ("INDEX" if "*" in text else "BASE")
    elif re.match(r"^-?(0x)?[0-9a-f]+h?$", text):
        fine = "CONST_NEAR" if len(text) <= 4 else "CONST_FAR"
    else:
        fine = "LABEL_"
    if level == "specific":
        return fine
    return "OP" if level == "root" else ("REG" if fine.startswith("REG") else fine.split("_")[0])


def parse(text: str) -> list[tuple[str, int, str, list[tuple[str, list[str]]]]]:
    """(function, block number, label, instructions) in order."""
    out, name, label, block, n = [], None, "", [], 0

    def close():
        nonlocal block, n
        if block:
            n += 1
            out.append((name, n, label, block))
        block = []

    for line in text.splitlines():
        line = line.split(";")[0].strip()
        if not line:
            continue
        if line.endswith(":"):
            close()
            if not line.startswith("."):
                name, n = line[:-1], 0
            label = line[:-1]
            continue
        mnemonic, _, rest = line.partition(" ")
        block.append((mnemonic.lower(), [o.strip().lower() for o in rest.split(",") if o.strip()]))
        if JUMPS.match(mnemonic.lower()):
            close()
            label = ""
    close()
    return out


def edges(blocks: list[tuple[str, int, str, list]]) -> list[tuple[str, int, int]]:
    """Jumps to labels and fall-through, by function and block number."""
    at = {(f, label): n for f, n, label, _ in blocks if label}
    have = {(f, n) for f, n, _, _ in blocks}
    out = set()
    for f, n, _, code in blocks:
        mnemonic, ops = code[-1]
        if mnemonic.startswith(("j", "loop")) and ops and (f, ops[0]) in at:
            out.add((f, n, at[f, ops[0]]))
        if mnemonic != "jmp" and not mnemonic.startswith("ret") and (f, n + 1) in have:
            out.add((f, n, n + 1))
    return sorted(out)


class ListingReader(DataSourceReader):
    def __init__(self, text: str):
        self.text = text

    def read(self, partition):
        for f, n, _, code in parse(self.text):
            yield f, n, "\n".join(" ".join([m, ", ".join(o)]).strip() for m, o in code)


class ListingSource(DataSource):
    """spark.read.format("assembly_listing").option("text", ...)."""

    @classmethod
    def name(cls):
        return "assembly_listing"

    def schema(self):
        return "function string, pos int, raw string"

    def reader(self, schema):
        return ListingReader(self.options.get("text", ""))

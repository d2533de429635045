"""Rows of a run that grow with its links, kept in columns: a link then takes some 30 bytes on the driver, as tuples it takes 300."""

from __future__ import annotations

from array import array
from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa

NUMBERS = {"long": ("q", pa.int64()), "int": ("i", pa.int32()), "double": ("d", pa.float64())}
OTHERS = {"string": pa.string(), "boolean": pa.bool_()}


class Column:
    """One column: nothing but a count while all values are the same; then numbers, or codes of the distinct values."""

    def __init__(self, kind: str):
        self.kind, self.type = NUMBERS.get(kind, ("i", OTHERS.get(kind)))
        self.coded = kind in OTHERS
        self.size, self.only, self.rest = 0, None, None
        self.values: list = []
        self.code: dict = {}
        self.null: set[int] = set()

    def append(self, value) -> None:
        if self.rest is None:
            if not self.size or value == self.only:
                self.size, self.only = self.size + 1, value
                return
            before, self.rest = self.size, array(self.kind)
            if not self.coded and self.only is None:
                self.null.update(range(before))
            self.rest.extend([self.stored(self.only)] * before)
        if value is None and not self.coded:
            self.null.add(self.size)
        self.rest.append(self.stored(value))
        self.size += 1

    def extend(self, value, n: int) -> None:
        """n more rows: all of the same value, or with the numbers of an array."""
        if not n:
            return
        if not isinstance(value, np.ndarray):
            self.append(value)
            if self.rest is None:
                self.size += n - 1
            else:
                for _ in range(n - 1):
                    self.append(value)
            return
        self.append(value[0].item())
        if n > 1:
            if self.rest is None:
                self.rest = array(self.kind, [self.stored(self.only)] * self.size)
            self.rest.frombytes(value[1:].astype(self.kind).tobytes())
            self.size += n - 1

    def stored(self, value):
        if not self.coded:
            return 0 if value is None else value
        if value not in self.code:
            self.code[value] = len(self.values)
            self.values.append(value)
        return self.code[value]

    def __getitem__(self, at: int):
        if self.rest is None:
            return self.only
        if self.coded:
            return self.values[self.rest[at]]
        return None if at in self.null else self.rest[at]

    def arrow(self) -> pa.Array:
        if self.rest is None:
            return pa.repeat(pa.scalar(self.only, self.type), self.size)
        if self.coded:
            return pa.array(self.values, self.type).take(pa.array(self.rest, pa.int32()))
        if self.null:
            return pa.array([self[i] for i in range(self.size)], self.type)
        return pa.Array.from_buffers(self.type, self.size, [None, pa.py_buffer(self.rest)])


class Rows(Sequence):
    """Tuples of a schema written as 'name type, ...'; read like a list of them."""

    def __init__(self, schema: str):
        self.names, kinds = zip(*[c.split() for c in schema.split(", ")], strict=True)
        self.columns = [Column(k) for k in kinds]

    def append(self, row: tuple) -> None:
        for column, value in zip(self.columns, row, strict=True):
            column.append(value)

    def extend(self, values: tuple, n: int) -> None:
        """n rows at once; of each column one value for all of them, or an array of numbers."""
        for column, value in zip(self.columns, values, strict=True):
            column.extend(value, n)

    def __len__(self) -> int:
        return self.columns[0].size

    def __getitem__(self, at):
        if isinstance(at, slice):
            return [self[i] for i in range(*at.indices(len(self)))]
        at = at + len(self) if at < 0 else at
        if not 0 <= at < len(self):
            raise IndexError(at)
        return tuple(c[at] for c in self.columns)

    def __iter__(self) -> Iterator[tuple]:
        return (self[i] for i in range(len(self)))

    def __eq__(self, other) -> bool:
        return len(self) == len(other) and all(a == b for a, b in zip(self, other, strict=True))

    __hash__ = None

    def table(self) -> pa.Table:
        return pa.table([c.arrow() for c in self.columns], names=list(self.names))

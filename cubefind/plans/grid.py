"""A cell as one number: its codes are the digits of a mixed radix, 0 standing for "all".

Peer-set keys then are two columns (axis, parent), whatever the number of dimensions, and stepping to a parent or a peer is
arithmetic. The number is a bigint where it fits, else a decimal of 38 digits. Expressions are SQL text, each a single call to
the JVM: built column by column, they took longer than the search of a thin cube.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from cubefind.operators.cube import bit


class Grid:
    def __init__(self, codes: list[str], sizes: list[int]):
        self.codes, self.sizes = codes, sizes
        self.times, room = [], 1
        for n in sizes:
            self.times.append(room)
            room *= n + 1
        if room > 10**38:
            raise ValueError("the domains' product exceeds 38 digits: leave out a dimension")
        self.kind = "bigint" if room < 2**63 else "decimal(38,0)"

    @property
    def d(self) -> int:
        return len(self.sizes)

    def number(self, value: int) -> Column:
        return F.expr(f"cast({value} as {self.kind})")

    def cell(self) -> Column:
        """From code columns."""
        return F.expr(f"cast({' + '.join([f'cast(0 as {self.kind})', *(f'cast({c} as {self.kind}) * cast({t} as {self.kind})' for c, t in zip(self.codes, self.times))])} as {self.kind})")

    def code_sql(self, i: int, cell: str = "cell") -> str:
        t, r = self.times[i], self.sizes[i] + 1
        if self.kind == "bigint":
            return f"cast(({cell} div {t}L) % {r}L as int)"
        return f"cast((({cell} % cast({t * r} as {self.kind})) - ({cell} % cast({t} as {self.kind}))) / cast({t} as {self.kind}) as int)"

    def code(self, i: int, cell: str = "cell") -> Column:
        return F.expr(self.code_sql(i, cell))

    def mask(self, bits: list[int], cell: str = "cell") -> Column:
        """The sum of the bits, one a dimension, of the dimensions that the cell fixes."""
        return F.expr(" + ".join(["0", *(f"CASE WHEN {self.code_sql(i, cell)} > 0 THEN {b} ELSE 0 END" for i, b in enumerate(bits))]))

    def gid(self, cell: str = "cell") -> Column:
        return self.mask([bit(self.d, i) for i in range(self.d)], cell)

    def all_codes(self, cell: str = "cell") -> list[Column]:
        return [F.expr(f"{self.code_sql(i, cell)} AS {c}") for i, c in enumerate(self.codes)]

    def opened(self, frame: DataFrame, axes: list[int] | None = None) -> DataFrame:
        """A row for every dimension that the row's cell fixes: axis, position on it, and the peer set's parent."""
        each = [
            f"named_struct('axis', {i}, 'position', {self.code_sql(i)}, 'parent', cast(cell - cast({self.code_sql(i)} as {self.kind}) * cast({self.times[i]} as {self.kind}) as {self.kind}))"
            for i in (range(self.d) if axes is None else axes)
        ]
        wide = frame.select("*", F.expr(f"explode(array({', '.join(each)})) AS e")).where("e.position > 0")  # a lambda would leave code generation
        return wide.select(*frame.columns, "e.axis", "e.position", "e.parent")

    def member(self, axis: Column, parent: Column, position: Column) -> Column:
        """The cell at a position of a peer set."""
        place = F.element_at(self.places(), axis + 1)
        return (parent + position.cast(self.kind) * place).cast(self.kind)

    def places(self) -> Column:
        """Array of the dimensions' place values."""
        return F.expr(f"array({', '.join(f'cast({t} as {self.kind})' for t in self.times)})")

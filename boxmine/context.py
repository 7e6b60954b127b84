"""Boolean data over three axes: heights, rows and columns.

Heights and rows are short axes, with dictionaries on the driver; columns may be many and stay distributed, each with its signature: bit
`hi * n + ri` is set if the cell is one. A box of heights H and rows R has exactly the columns whose signature holds
the bits of H x R, so that miners work on signatures and never carry sets of columns.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import IntegralType

from boxmine.functions import binarize, bits
from boxmine.storage import written

#: Bytes up to which a context may be on the driver and at every worker: a column takes 8 for each word of its signature, or for each height if those are more (rows
#: of merged slices are words of their own).
LOCAL_BYTES = 1 << 28
#: Bits of signatures up to which heights and rows are swapped by an expression; beyond it cells are encoded anew.
SWAP_BITS = 512
#: A short axis is kept on the driver: so many labels at most.
SHORT_AXIS = 4096


@dataclass(frozen=True)
class ContextSpec:
    """Which columns of a facts table are the axes and the measure (none: 1), and how facts become cells."""

    h: str
    r: str
    c: str
    v: str | None = None
    binarizer: str = "row_mean"
    empty_row: str = "zeros"
    least: int = 1
    quantile: float = 0.5


@dataclass
class LocalContext:
    """The context as sets of columns: ones[h][r] has bit ci for each column that is one at (h, r). labels: the columns', as an Arrow array, if they are known."""

    l: int
    n: int
    m: int
    ones: list[list[int]]
    labels: pa.Array | None = None

    @property
    def every(self) -> int:
        return (1 << self.m) - 1

    def zeros(self, h: int) -> int:
        return sum(self.m - x.bit_count() for x in self.ones[h])

    def transposed(self, axes: str) -> LocalContext:
        """axes: which of h, r, c become heights, rows and columns, such as 'rhc'."""
        size = {"h": self.l, "r": self.n, "c": self.m}
        l, n, m = (size[a] for a in axes)
        out = [[0] * n for _ in range(l)]
        for h, row in enumerate(self.ones):
            for r, cs in enumerate(row):
                if axes[2] == "c":
                    a, b = (h, r) if axes[0] == "h" else (r, h)
                    out[a][b] = cs
                    continue
                for c in bits.members(cs):
                    at = {"h": h, "r": r, "c": c}
                    out[at[axes[0]]][at[axes[1]]] |= 1 << at[axes[2]]
        return LocalContext(l, n, m, out, self.labels if axes[2] == "c" else None)


@dataclass
class BoxContext:
    """signatures: ci, c, words s0, s1, ... (a row for each column of the domain, also without ones)."""

    spark: SparkSession
    h_labels: list[str]
    r_labels: list[str]
    signatures: DataFrame
    cells: DataFrame
    _m: int | None = field(default=None)
    _local: LocalContext | None = field(default=None)
    _compact: dict = field(default_factory=dict)
    _turned: dict = field(default_factory=dict)
    _shared: dict = field(default_factory=dict)

    @property
    def l(self) -> int:  # noqa: E743
        return len(self.h_labels)

    @property
    def n(self) -> int:
        return len(self.r_labels)

    @property
    def m(self) -> int:
        if self._m is None:
            self._m = self.signatures.count()
        return self._m

    @property
    def bits(self) -> int:
        return self.l * self.n

    @property
    def words(self) -> list[str]:
        return bits.names(self.bits)

    @classmethod
    def from_cells(cls, cells: DataFrame, axis_h: DataFrame, axis_r: DataFrame, axis_c: DataFrame) -> BoxContext:
        """cells (h, r, c), all ones, each at most once; axes with all labels of the domain."""
        spark = cells.sparkSession
        hs, rs = (sorted(x[0] for x in a.distinct().limit(SHORT_AXIS + 1).collect()) for a in (axis_h.select(F.col("h").cast("string")), axis_r.select(F.col("r").cast("string"))))
        if max(len(hs), len(rs)) > SHORT_AXIS:
            raise ValueError(f"heights and rows are short axes, of {SHORT_AXIS} labels at most; make the long axis the columns")
        table = lambda xs, i, x: spark.createDataFrame(list(enumerate(xs)), f"{i} int, {x} string")
        coded = cells.select(*[F.col(x).cast("string") for x in "hrc"]).join(F.broadcast(table(hs, "hi", "h")), "h").join(F.broadcast(table(rs, "ri", "r")), "r")
        bit = F.col("hi") * len(rs) + F.col("ri")
        k = bits.n_words(len(hs) * len(rs))
        words = coded.groupBy("c").agg(*[F.bit_or(bits.set_bit(bit, w)).alias(f"s{w}") for w in range(k)])
        every = axis_c.select(F.col("c").cast("string")).distinct().join(words, "c", "left").select("c", *[F.coalesce(f"s{w}", F.lit(0).cast("bigint")).alias(f"s{w}") for w in range(k)])
        return cls(spark, hs, rs, every, cells)

    @classmethod
    def from_facts(cls, df: DataFrame, spec: ContextSpec) -> BoxContext:
        v = F.lit(1) if spec.v is None else F.col(spec.v)
        facts = df.select(*[F.col(getattr(spec, x)).cast("string").alias(x) for x in "hrc"], v.cast("long").alias("v"))
        seen = written(binarize.summed(facts), "cells")  # the facts are read once; what follows works on cells
        axes = tuple(seen.select(x).distinct() for x in "hrc")
        cells = {
            "row_mean": lambda: binarize.binarize_row_mean(seen, axes, spec.empty_row), "presence": lambda: binarize.binarize_presence(seen), "threshold": lambda: binarize.binarize_threshold(seen, spec.least),
            "global_mean": lambda: binarize.binarize_global_mean(seen), "column_mean": lambda: binarize.binarize_column_mean(seen), "quantile": lambda: binarize.binarize_quantile(seen, spec.quantile),
        }[spec.binarizer]()
        return cls.from_cells(cells, *axes)

    @classmethod
    def from_wide(cls, df: DataFrame, names: list[str]) -> BoxContext:
        """From facts with the measures of a height and a column in one row: (h, c, a BIGINT for each name), (h, c) at most once; names are the rows' labels. As from_facts of the
        unpivoted table with row means, without a row for each cell: what is shuffled are rows and signatures."""
        spark = df.sparkSession
        key = F.col("c") if isinstance(df.schema["c"].dataType, IntegralType) else F.col("c").cast("string")  # numbers become labels when a column is one row
        told = df.where("h is not null and c is not null").select(F.col("h").cast("string").alias("h"), key.alias("c"), *[F.coalesce(F.col(x), F.lit(0)).cast("long").alias(x) for x in names])
        wide, rs = written(told, "cells"), sorted(names)
        sums = wide.groupBy("h").agg(*[F.sum(x).alias(x) for x in names]).limit(SHORT_AXIS + 1).collect()
        if max(len(sums), len(rs)) > SHORT_AXIS:
            raise ValueError(f"heights and rows are short axes, of {SHORT_AXIS} labels at most; make the long axis the columns")
        if not sums:
            rs = []
        total = {x["h"]: x for x in sums}
        hs = sorted(total)
        m, k, n = wide.select("c").distinct().count(), bits.n_words(len(hs) * len(rs)), len(rs)
        # a missing cell is a 0, which counts where the sum is not positive
        low = {h: [r for r, x in enumerate(rs) if total[h][x] <= 0] for h in hs}
        table = spark.createDataFrame([(i, h, *[total[h][x] for x in rs], *bits.to_words(sum(1 << i * n + r for r in low[h]), len(hs) * n)) for i, h in enumerate(hs)], ", ".join(["hi int, h string", *[f"t{r} bigint" for r in range(n)], *[f"z{w} bigint" for w in range(k)]]))
        # a height's rows as bits first, and these moved into words: short expressions, which are compiled
        none = F.lit(0).cast("bigint")
        runs = range(0, n, bits.WORD)
        ones = [reduce(Column.bitwiseOR, [F.when(F.col(rs[r]) * m >= F.col(f"t{r}"), F.lit(1 << r - i).cast("bigint")).otherwise(none) for r in range(i, min(n, i + bits.WORD))]) for i in runs]
        met = wide.join(F.broadcast(table), "h").select("c", "hi", *[x.alias(f"o{i}") for i, x in zip(runs, ones, strict=True)], *[f"z{w}" for w in range(k)])  # a row a height
        word = lambda w: reduce(Column.bitwiseOR, [bits.moved(F.col(f"o{i}"), F.col("hi") * n + i, w) for i in runs], none)
        every = bits.to_words(sum(1 << i * n + r for i, h in enumerate(hs) for r in low[h]), max(1, len(hs) * n))
        lows = [w for w in range(k) if every[w]]
        words = met.groupBy("c").agg(*[F.bit_or(word(w)).alias(f"s{w}") for w in range(k)], *[F.bit_or(f"z{w}").alias(f"z{w}") for w in lows])
        signatures = words.select(F.col("c").cast("string").alias("c"), *[(F.col(f"s{w}").bitwiseOR(F.lit(every[w]).cast("bigint").bitwiseAND(F.bitwise_not(f"z{w}"))) if w in lows else F.col(f"s{w}")).alias(f"s{w}") for w in range(k)])
        signatures = written(signatures, "signatures")
        at = spark.createDataFrame([(i * n + r, h, x) for i, h in enumerate(hs) for r, x in enumerate(rs)], "bit int, h string, r string")
        cells = signatures.join(F.broadcast(at), bits.has_bit([F.col(f"s{w}") for w in range(k)], F.col("bit"))).select("h", "r", "c")
        return cls(spark, hs, rs, signatures, cells, m)

    @classmethod
    def from_matrices(cls, spark: SparkSession, slices: dict[str, list[str]], rows: list[str] | None = None, columns: list[str] | None = None) -> BoxContext:
        """Slices as lists of strings of 0 and 1; labels default to r1, r2, ... and c1, c2, ..."""
        some = next(iter(slices.values()))
        rows, columns = rows or [f"r{i + 1}" for i in range(len(some))], columns or [f"c{i + 1}" for i in range(len(some[0]))]
        frame = lambda xs, x: spark.createDataFrame([(y,) for y in xs], f"{x} string")
        cells = [(h, r, c) for h, m in slices.items() for r, line in zip(rows, m, strict=True) for c, bit in zip(columns, line, strict=True) if bit == "1"]
        return cls.from_cells(spark.createDataFrame(cells, "h string, r string, c string"), frame(slices, "h"), frame(rows, "r"), frame(columns, "c"))

    def transpose(self, axes: str) -> BoxContext:
        """The same data with other axes as heights, rows and columns: 'rhc' swaps heights and rows, which only moves the bits of signatures."""
        to = dict(zip(axes, "hrc", strict=True))
        cells = self.cells.select(*[F.col(a).cast("string").alias(to[a]) for a in "hrc"])
        if axes == "hrc":
            return self
        if axes == "rhc" and self.bits <= SWAP_BITS:
            local = None if self._local is None else self._local.transposed(axes)
            if axes not in self._turned:  # with what it keeps of itself
                self._turned[axes] = BoxContext(self.spark, self.r_labels, self.h_labels, self.signatures.select("c", *self._swapped()), cells, self._m, local)
            if self._turned[axes]._local is None:
                self._turned[axes]._local = local
            return self._turned[axes]
        labels = {"h": self.spark.createDataFrame([(x,) for x in self.h_labels], "h string"), "r": self.spark.createDataFrame([(x,) for x in self.r_labels], "r string"), "c": self.signatures.select("c")}
        return BoxContext.from_cells(cells, *[labels[a].toDF(x) for a, x in zip(axes, "hrc", strict=True)])

    def _swapped(self) -> list[Column]:
        """Words of signatures with rows as heights: bit h * n + r goes to r * l + h."""
        moved: list[list[str]] = [[] for _ in self.words]  # as text: an expression made call by call takes seconds
        for h in range(self.l):
            for r in range(self.n):
                (w, b), (v, d) = divmod(h * self.n + r, bits.WORD), divmod(r * self.l + h, bits.WORD)
                moved[v].append(f"shiftleft(cast(getbit(s{w}, {b}) AS BIGINT), {d})")
        return [F.expr(" | ".join(["0L", *terms])).alias(f"s{v}") for v, terms in enumerate(moved)]

    def auto_axes(self) -> str:
        """The shortest axis as heights, the longest as columns; of equals the given order."""
        return "".join(sorted("hrc", key=lambda a: ({"h": self.l, "r": self.n, "c": self.m}[a], "hrc".index(a))))

    @property
    def local_bytes(self) -> int:
        return 8 * self.m * max(len(self.words), self.l)

    def local(self) -> LocalContext:
        """On the driver, if it fits LOCAL_BYTES. Columns are numbered in the order of their labels."""
        if self._local is None:
            if self.local_bytes > LOCAL_BYTES:
                raise ValueError(f"{self.m} columns of {self.bits} bits are over LOCAL_BYTES; use the distributed form")
            table = self.signatures.select("c", *self.words).orderBy("c").toArrow()
            words = [table.column(w).to_numpy() for w in self.words]
            ones = [[0] * self.n for _ in range(self.l)]
            for b in range(self.bits):
                w, at = divmod(b, bits.WORD)
                ones[b // self.n][b % self.n] = int.from_bytes(np.packbits((words[w] >> at) & 1 != 0, bitorder="little").tobytes(), "little")
            self._local = LocalContext(self.l, self.n, self.m, ones, table.column("c").combine_chunks())
            del table, words
            pa.default_memory_pool().release_unused()
        return self._local

    def compact(self, axes: str = "hrc", distinct: bool = True):
        """The local context's columns, alike ones as one (if distinct), with other axes as heights, rows and columns; kept."""
        from boxmine.operators.compact import compacted

        if axes in self._turned and self._local is not None:
            return self.transpose(axes).compact("hrc", distinct)  # kept once for both
        key = axes, distinct
        if key not in self._compact:
            self._compact[key] = compacted(self.local() if axes == "hrc" else self.local().transposed(axes), distinct)
        return self._compact[key]

    def shared(self, axes: str = "hrc", distinct: bool = True):
        """What compact has, at every worker: sent once for all runs on a context."""
        if axes in self._turned and self._local is not None:
            return self.transpose(axes).shared("hrc", distinct)
        key = axes, distinct
        if key not in self._shared:
            self._shared[key] = self.spark.sparkContext.broadcast(self.compact(axes, distinct)._replace(place=None))
        return self._shared[key]

    def compacted(self) -> DataFrame:
        """Distinct signatures with their number of columns, `weight`."""
        return self.signatures.groupBy(*self.words).agg(F.count("*").alias("weight"))

    def blockers(self, order: list[int] | None = None) -> DataFrame:
        """(pos, h, r, n_zeros, zeros): for each slice-row with zeros the columns that are zero there, by height then row. order: of the heights."""
        order = order or list(range(self.l))
        places = [(i * self.n + r, h * self.n + r, self.h_labels[h], self.r_labels[r]) for i, h in enumerate(order) for r in range(self.n)]
        table = self.spark.createDataFrame(places, "pos int, bit int, h string, r string")
        pairs = self.signatures.join(F.broadcast(table), ~bits.has_bit([F.col(w) for w in self.words], F.col("bit")))
        return pairs.groupBy("pos", "h", "r").agg(F.count("*").alias("n_zeros"), F.array_join(F.array_sort(F.collect_list("c")), ",").alias("zeros"))

    def stats(self) -> DataFrame:
        """(h, ones, zeros, rank): zeros of each slice, and its rank with most zeros first."""
        from pyspark.sql import Window

        per = [F.sum(sum((F.getbit(F.col(f"s{(h * self.n + r) // bits.WORD}"), F.lit((h * self.n + r) % bits.WORD)).cast("long") for r in range(self.n)), F.lit(0))).alias(f"o{h}") for h in range(self.l)]
        one = self.signatures.agg(*per, F.count("*").alias("m"))
        rows = one.select(F.explode(F.array(*[F.struct(F.lit(x).alias("h"), F.col(f"o{i}").alias("ones"), (F.col("m") * self.n - F.col(f"o{i}")).alias("zeros")) for i, x in enumerate(self.h_labels)])).alias("x")).select("x.*")
        return rows.withColumn("rank", F.row_number().over(Window.orderBy(F.desc("zeros"), "h")).cast("long"))

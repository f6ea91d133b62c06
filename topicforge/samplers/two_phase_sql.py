"""The relational definition of the sampler as DuckDB SQL, with the MD5 draws: what every strategy must equal row for row."""

from __future__ import annotations

from topicforge.functions.draws import md5_uniform_sql as u
from topicforge.params import LdaParams

BASKETS = """tok AS MATERIALIZED (
  SELECT l_orderkey::BIGINT AS doc,
         (row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_extendedprice) - 1)::INT AS pos,
         l_partkey::INT AS word,
         row_number() OVER (PARTITION BY l_partkey ORDER BY l_orderkey, l_linenumber, l_suppkey, l_extendedprice) - 1 AS wpos
  FROM lineitem)"""


class Chain:
    """A growing list of common table expressions; `state` is the name of the last one."""

    def __init__(self, params: LdaParams, tokens: str = BASKETS):
        self.p, self.parts, self.n = params, [tokens], 0
        cols = ", ".join(f"NULL::INT AS p{i + 1}" for i in range(params.m))
        self.parts.append("size AS MATERIALIZED (SELECT count(DISTINCT word)::DOUBLE AS v FROM tok)")
        self.state = self._add(f"SELECT doc, pos, word, wpos, floor({float(params.k)}::DOUBLE * {u('init', params.seed, 'doc', 'pos')})::INT AS z, {cols} FROM tok")
        self.ck = None

    def _add(self, sql: str) -> str:
        self.n += 1
        self.parts.append(f"r{self.n} AS MATERIALIZED ({sql})")
        return f"r{self.n}"

    def totals(self) -> None:
        self.ck = self._add(f"SELECT z, count(*)::DOUBLE AS c FROM {self.state} GROUP BY z")

    def accept(self, side: str, it: int) -> None:
        p = self.p
        counts = self._add(f"SELECT {side} AS k, z, count(*)::DOUBLE AS c FROM {self.state} GROUP BY ALL")
        kind = "accdoc" if side == "word" else "accword"
        alphas = "[" + ", ".join(f"{a!r}::DOUBLE" for a in p.alpha_vector) + "]"
        keep = ", ".join(f"s.p{j + 1}" for j in range(p.m))
        for i in range(p.m):
            at, af = (f"{p.beta!r}::DOUBLE",) * 2 if side == "word" else (f"{alphas}[s.p{i + 1} + 1]", f"{alphas}[s.z + 1]")
            bar = f"(size.v * {p.beta!r}::DOUBLE)"
            ratio = f"((coalesce(t.c, 0) + {at}) / (coalesce(f.c, 0) + {af})) * ((coalesce(kf.c, 0) + {bar}) / (coalesce(kt.c, 0) + {bar}))"
            self.state = self._add(
                f"SELECT s.doc, s.pos, s.word, s.wpos, CASE WHEN {u(kind, p.seed, it, 's.doc', 's.pos', i + 1)} < {ratio} THEN s.p{i + 1} ELSE s.z END AS z, {keep} "
                f"FROM {self.state} s CROSS JOIN size LEFT JOIN {counts} t ON t.k = s.{side} AND t.z = s.p{i + 1} LEFT JOIN {counts} f ON f.k = s.{side} AND f.z = s.z "
                f"LEFT JOIN {self.ck} kf ON kf.z = s.z LEFT JOIN {self.ck} kt ON kt.z = s.p{i + 1}"
            )

    def draw(self, side: str, it: int) -> None:
        p = self.p
        member = "wpos" if side == "word" else "pos"
        lengths = self._add(f"SELECT {side} AS k, count(*)::DOUBLE AS n FROM {self.state} GROUP BY ALL")
        smooth = (p.k * p.beta if p.smooth_word else 0.0) if side == "word" else p.alpha_sum
        scan = (p.word_draw if side == "word" else p.doc_draw) == "scan"
        key = lambda kind, i: u(f"{kind}{side}", p.seed, it, "s.doc", "s.pos", i + 1)
        places = ", ".join(f"floor({key('pos', i)} * l.n)::BIGINT AS at{i + 1}" for i in range(p.m))
        # one member a step, each an equi join, so that no planner multiplies members with each other
        rows = self._add(f"SELECT s.doc, s.pos, s.word, s.wpos, s.z, l.n, {places} FROM {self.state} s JOIN {lengths} l ON l.k = s.{side}")
        # a scan of cumulative counts ends at the same label as a place among the members in order of label
        place = f"row_number() OVER (PARTITION BY {side} ORDER BY z) - 1" if scan else f"{member}::BIGINT"
        members = self._add(f"SELECT {side} AS k, {place} AS at, z AS mz FROM {self.state}")
        for i in range(p.m):
            if side == "word" or p.symmetric:
                other = f"floor({key('uni', i)} * {float(p.k)}::DOUBLE)::INT"
            else:
                total, upto = 0.0, []
                for a in p.alpha_vector:
                    total += a
                    upto.append(total)
                other = "(" + " + ".join(f"CASE WHEN {c!r}::DOUBLE <= {key('uni', i)} * {total!r}::DOUBLE THEN 1 ELSE 0 END" for c in upto[:-1]) + ")::INT"
            rows = self._add(
                f"SELECT s.*, CASE WHEN {key('mix', i)} < s.n / (s.n + {smooth!r}::DOUBLE) THEN m.mz ELSE {other} END AS p{i + 1} "
                f"FROM {rows} s JOIN {members} m ON m.k = s.{side} AND m.at = s.at{i + 1}"
            )
        self.state = self._add(f"SELECT doc, pos, word, wpos, z, {', '.join(f'p{i + 1}' for i in range(p.m))} FROM {rows}")

    def bootstrap(self) -> "Chain":
        self.draw("doc" if self.p.start == "word" else "word", 0)
        return self

    def iteration(self, it: int, sides: tuple[str, ...] | None = None) -> "Chain":
        order = sides or (("word", "doc") if self.p.start == "word" else ("doc", "word"))
        for n, side in enumerate(order):
            if not n or self.p.ck_refresh == "phase":
                self.totals()
            if ("doc" if side == "word" else "word") in self.p.proposals:
                self.accept(side, it)
            if side in self.p.proposals:
                self.draw(side, it)
        return self

    def select(self, sql: str | None = None) -> str:
        cols = ", ".join(f"p{i + 1}" for i in range(self.p.m))
        return "WITH " + ",\n".join(self.parts) + "\n" + (sql or f"SELECT doc, pos, word, wpos, z, {cols} FROM {{state}}").replace("{state}", self.state)

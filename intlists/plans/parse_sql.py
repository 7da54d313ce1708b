"""DuckDB SQL that trains a book, parses blocks with it and adds up sizes, written
independently of the kernels: longest match by a walk over places, interpolative
tails by a walk over stretches, word codecs by a walk over words."""

from __future__ import annotations

from intlists.operators import codebook as K
from intlists.plans import tables as T

BITS = "length(bin({0}))"
CONTEXT = {
    "loglog": "(list_max(vals) > 2)::int + (list_max(vals) > 4)::int + (list_max(vals) > 16)::int + (list_max(vals) > 256)::int + (list_max(vals) > 65536)::int",
    "log2": "(length(bin(list_max(vals))) - 1)::int",
}


def parse(name: str, b: int = 8, width: int = 16, size: int = 256, score: str = "frequency", runs: bool = True,
          context: str | None = None, train: str = "true", blocks: str = "true", period="exhaustive") -> str:
    """CTE bodies (after WITH RECURSIVE) that end in un: stream, list_id, block_no, units of
    the blocks for which `blocks` holds, under books of those for which `train` does;
    and, before, in used: stream, ctx, kind, len, target, cost, one row a code."""
    lengths = [1 << k for k in range(width.bit_length())]
    ctx = CONTEXT[context] if context else "0"
    spans = [n for n in K.run_lengths(size, width)] if runs else []
    room = K.capacity(b, width, size)
    if period == "exhaustive":
        step, weight, rows = "len", "1", f"b where n = {size} and ({train})"
    elif period <= size:
        step, weight, rows = str(period), f"{period} // len", f"b where n = {size} and ({train})"
    else:
        step, weight = str(size), f"{period} // len"
        rows = f"(select * from b where n = {size} and ({train}) qualify (row_number() over (partition by stream order by list_id, block_no) - 1) % {period // size} = 0)"
    edges = f"""{T.blocks_sql(name, size)},
tl as (select stream, {ctx} ctx, vals, unnest({lengths}) len from {rows}),
ti as (select *, unnest(range(0, {size} - len + 1, {step})) i from tl),
c as (select stream, ctx, len, vals[i + 1:i + len] target, sum({weight})::bigint freq from ti group by all),
dict as (select * from (select *, row_number() over (partition by stream, ctx order by {T.ORDER_SQL[score]}) as rank from c) where rank <= {room}),
fb as (select row_number() over (order by stream, list_id, block_no) k, stream, {ctx} ctx, list_id, block_no, vals from b where n = {size} and ({blocks})),
win as (select k, stream, ctx, vals, len, unnest(range(0, {size} - len + 1)) i from (select *, unnest({lengths + spans}) len from fb)),
hit as (select k, i, win.len, 1::bigint cost, 'target' kind, dict.target from win join dict on dict.stream = win.stream and dict.ctx = win.ctx and dict.len = win.len and dict.target = vals[i + 1:i + win.len]),
ones as (select k, i, len, 1::bigint cost, 'run' kind, null::bigint[] target from win where len > {width} and vals[i + 1] = 1 and vals[i + len] = 1 and list_max(vals[i + 1:i + len]) = 1),
esc as (select k, i, 1 len, 1 + greatest(1, ceil({BITS.format('vals[i + 1] - 1')} / {float(b)})::bigint) cost, 'escape' kind, null::bigint[] target from win where len = 1),
edge as (select * from hit union all select * from ones union all select * from esc)"""
    return edges + f""",
best as (select * from edge qualify row_number() over (partition by k, i order by len desc, cost) = 1),
walk as (select k, list_reduce(list_prepend([0::bigint], list([i, len::bigint] order by i)),
  lambda a, x: case when a[1] = x[1] then list_prepend(x[1] + x[2], list_append(a[2:], x[1])) else a end) v from best group by k),
seen as (select k, unnest(v[2:]) i from walk),
used as (select fb.k, stream, ctx, list_id, block_no, kind, best.len, best.target, cost from seen join best on best.k = seen.k and best.i = seen.i join fb on fb.k = seen.k),
un as (select stream, list_id, block_no, sum(cost)::bigint units from used group by all)"""


def nbytes(b: int, extra: int = 0) -> str:
    """Payload bytes of a block of `units`."""
    return f"(ceil(units * {b} / 8.0)::bigint + {extra})"


def packed_bytes(b: int, width: int = 16, size: int = 256) -> str:
    """CTE body book: stream, dictionary bytes (of all contexts' packed layouts)."""
    return f"""
kept as (select stream, ctx, target, len, lead(target) over (partition by stream, ctx order by target) follows from dict),
left_over as (select stream, ctx, sum(len) symbols from kept where follows is null or follows[1:len] <> target group by 1, 2),
sized as (select stream, ctx, count(*) codes from dict group by 1, 2),
book as (select stream, sum(4 * (least({1 << b}, coalesce(codes, 0) + {K.reserved(b, width, size)}) + coalesce(symbols, 0)))::bigint dictionary
  from (select unnest(['docids', 'freqs']) stream) s left join (sized join left_over using (stream, ctx)) using (stream) group by stream)"""


def interp(rows: str, tag: str = "ip") -> str:
    """CTE body {tag}b: stream, list_id, block_no, nbytes of block rows under the interpolative codec."""
    return f"""
{tag}s as (select row_number() over () k, stream, list_id, block_no, n, list_transform(range(1, n + 1), lambda j: list_sum(vals[1:j])::bigint) s from {rows}),
{tag}v as (select k, 0::bigint a, (n - 1)::bigint e, 1::bigint lo, (s[n] - 1)::bigint hi from {tag}s
  union all select k, unnest([a, m + 1]), unnest([m, e]), unnest([lo, x + 1]), unnest([x - 1, hi])
  from (select v.k, a, e, lo, hi, a + (e - a) // 2 m, s[a + (e - a) // 2 + 1] x from {tag}v v join {tag}s t on t.k = v.k where e > a and hi - lo + 1 > e - a)),
{tag}n as (select v.k, s[m + 1] - lo - (m - a) x, hi - (e - 1 - m) - lo - (m - a) + 1 sz from (select *, a + (e - a) // 2 m from {tag}v where e > a and hi - lo + 1 > e - a) v join {tag}s t on t.k = v.k),
{tag}w as (select k, sum(case when sz > 1 then greatest({BITS.format('sz - 1')} - 1, 0) + (x >= (1::bigint << {BITS.format('sz - 1')}) - sz)::int else 0 end) bits from {tag}n group by k),
{tag}b as (select stream, list_id, block_no, n, (ceil({BITS.format('s[n]')} / 7.0)::bigint + ceil(coalesce(bits, 0) / 8.0)::bigint) nbytes from {tag}s t left join {tag}w w on w.k = t.k)"""


def words(name: str, layouts: list[tuple[int, ...]], top_bits: int, size: int = 256) -> str:
    """CTE bodies that end in wn: k, stream, list_id, words of all blocks under the greedy
    choice of layouts (value widths), two words for a value that none takes."""
    fits = []
    for x in layouts:
        if len(set(x)) == 1:
            fits.append(f"({len(x)}, list_max(ahead[1:{len(x)}]) < {1 << x[0]})")
        elif x[0] > x[-1]:
            fits.append(f"({len(x)}, ahead[1] < {1 << x[0]} and coalesce(list_max(ahead[2:{len(x)}]), 0) < {1 << x[-1]})")
        else:
            fits.append(f"({len(x)}, coalesce(list_max(ahead[1:{len(x) - 1}]), 0) < {1 << x[0]} and coalesce(ahead[{len(x)}], 0) < {1 << x[-1]})")
    tests = ", ".join(f"case when {f[1:-1].split(', ', 1)[1]} then {f[1:].split(',', 1)[0]} else 0 end" for f in fits)
    return f"""{T.blocks_sql(name, size)},
wb as (select row_number() over () k, stream, list_id, n, vals from b),
wp as (select k, n, unnest(range(0, n)) i, vals from wb),
wa as (select k, n, i, greatest({tests}) took from (select k, n, i, vals[i + 1:i + {max(map(len, layouts))}] ahead from wp)),
wl as (select k, list_reduce(list_prepend(0::bigint, list((i << 20) + (greatest(1, took) << 8) + case when took = 0 then 2 else 1 end order by i)),
  lambda a, x: case when (a >> 32) = (x >> 20) then a + (((x >> 8) & 4095) << 32) + (x & 255) else a end) a from wa group by k),
wn as (select wb.k, stream, list_id, a & 4294967295 words from wl join wb on wb.k = wl.k)"""

"""DuckDB SQL of chain synthesis, written from the definition and not from the Spark code."""


def u(ident: str, seed: int, name: str) -> str:
    return f"(('0x' || substr(md5({ident} || ':{seed}:{name}'), 1, 8))::BIGINT / 4294967296.0::DOUBLE)"


def levels_list(k: int, placement: str = "left") -> str:
    return "[" + ", ".join(repr((i + (0.5 if placement == "mid" else 0.0)) / k) for i in range(k)) + "]"


def chain(source: str, columns: list[tuple[str, str]], order: list[str], start: str, *, seed: int = 42, levels: int = 20, placement: str = "left", bins: int = 16, batches: int = 0, trial: int = 0, trials: int = 1, draw: str = "sample", given: dict | None = None, last_only: bool = False, cast: dict | None = None) -> str:
    """``source``: a SELECT of row_id and the columns. Every earlier column is a condition and no cell is left out."""
    kind, given, cast = dict(columns), given or {}, cast or {}
    batch = f", (row_number() over (order by {u('row_id::VARCHAR', seed, 'batch')}, row_id) - 1) % {batches} as batch_id" if batches else ""
    ctes = [f"src as (select s.*{batch} from ({source}) s)"]
    cuts = [f"list_transform(quantile_cont({c}::DOUBLE, [{', '.join(repr(k / bins) for k in range(1, bins))}]), lambda e: round(e, 6)) as e_{c}" for c, k in columns if k == "continuous"]
    # Each batch has cuts of its own.
    own, with_cuts = ("batch_id as cut_of, ", "join cuts on batch_id = cut_of") if batches and cuts else ("", "cross join cuts")
    ctes.append(f"cuts as (select {own}{', '.join(cuts)} from src{' group by batch_id' if own else ''})" if cuts else "cuts as (select 1 as none)")

    def cell(c, x):
        return f"coalesce({x}::VARCHAR, '∅')" if kind[c] == "discrete" else f"coalesce(len(list_filter(e_{c}, lambda e: e <= {x}))::VARCHAR, '∅')"

    ctes.append(f"r as (select src.*, {', '.join(f'{cell(c, c)} as k_{c}' for c, _ in columns)} from src {with_cuts})")
    keys = ["batch_id"] if batches else []
    extra = "".join(f", {k}" for k in keys)
    uid = f"'{trial}:' || row_id::VARCHAR" if trial else "row_id::VARCHAR"
    if trials > 1:
        ctes.append(f"q0 as (select t.trial::VARCHAR || ':' || row_id::VARCHAR as uid, t.trial::INT as trial{extra} from r, (select unnest(range({trials})) as trial) t)")
    else:
        fixed = "".join(f", '{v}' as {c}, '{v}' as k_{c}" for c, v in given.items())
        ctes.append(f"q0 as (select {uid} as uid{extra}{fixed} from r)")
    step = 0

    def draws(of, out, parents):
        nonlocal step
        by = [*keys, *(f"k_{p}" for p, _ in parents)]
        group = ", ".join(by)
        on = " and ".join([f"q.{k} = d.{k}" for k in keys] + [f"q.{q} = d.k_{p}" for p, q in parents]) or "true"
        name, uu = f"d{step}", u("q.uid", seed, out)
        sel = group + ", " if group else ""
        part = f"partition by {group}" if group else ""
        if kind[of] == "discrete":
            ctes.append(f"{name} as (select {sel}v, n, sum(n) over ({part} order by v rows unbounded preceding)::DOUBLE as hi, sum(n) over ({part})::DOUBLE as tot, row_number() over ({part} order by n desc, v) as rk from (select {sel}k_{of} as v, count(*) as n from r group by all))")
            pick = "d.rk = 1" if draw == "mode" else f"{uu} * d.tot >= d.hi - d.n and {uu} * d.tot < d.hi"
            value, join = "d.v", f"left join {name} d on {on} and {pick}"
            new = "coalesce(d.v, '∅')"
        else:
            ctes.append(f"{name} as (select {sel}list_sort(quantile_cont({of}::DOUBLE, {levels_list(levels, placement)})) as g from r{' group by ' + group if group else ''})")
            if draw == "interpolate":
                at = f"({uu} * {levels - 1})"
                value = f"round(d.g[floor({at})::INT + 1] + (d.g[least(floor({at})::INT + 2, {levels})] - d.g[floor({at})::INT + 1]) * ({at} - floor({at})), 6)"
            else:
                value = f"round(d.g[floor({uu} * {levels})::INT + 1], 6)"
            join, new = f"left join {name} d on {on}", cell(of, value)
        old = f"q{step}"
        step += 1
        bounds = "" if kind[of] == "discrete" else " join cuts on q.batch_id = cut_of" if own else " cross join cuts"
        ctes.append(f"q{step} as (select q.*, {value} as {out}, {new} as k_{out} from {old} q {join}{bounds})")

    done = list(given)
    for c in [o for o in order if o not in given]:
        if not done:
            if c == start:
                draws_as_first(ctes, draws, start)
                ctes.append(f"q{step}f as (select * rename (__s0 as {c}, k___s0 as k_{c}) from q{step})")
                ctes.append(f"q{step + 1} as (select * from q{step}f)")
                step += 1
            else:
                draws(start, "__s0", [])
                draws(c, c, [(start, "k___s0")])
        else:
            draws(c, c, [(p, f"k_{p}") for p in done])
        done.append(c)
    names = [order[-1]] if last_only else [c for c, _ in columns]
    shown = ", ".join(f"{c}::{cast[c]} as {c}" if c in cast else c for c in names)
    more = extra + (", trial" if trials > 1 else "")
    return f"with {', '.join(ctes)} select uid{more}, {shown} from q{step}"


def draws_as_first(ctes, draws, start):
    draws(start, "__s0", [])

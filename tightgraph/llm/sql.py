"""DuckDB SQL for the queries that SQL can express."""

from __future__ import annotations

from tightgraph.llm import divergence as D
from tightgraph.llm import mixing as M

_WORDS = r"list_filter(string_split_regex(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda w: w <> '')"


def mixing_sql(rounds: int = 8) -> str:
    """Quotients are listed block by block and ranked; resharing is unrolled."""
    weights = "[" + ", ".join(f"{w}::DOUBLE" for w in M.WEIGHTS) + "]"
    out = [
        f"d AS MATERIALIZED (SELECT doc_id, source, len({_WORDS})::BIGINT AS size, md5('{M.SEED}:' || coalesce(doc_id::VARCHAR, '') || ':' || md5(coalesce(text, ''))) AS turn FROM documents)",
        f"s AS MATERIALIZED (SELECT source, sum(size)::BIGINT AS ssize, least({M.MAX_SHARDS}, greatest(1, ceil(count(*) / {M.SHARD_ROWS}.0)))::BIGINT AS shards, row_number() OVER (ORDER BY source NULLS LAST) - 1 AS rank FROM d GROUP BY source)",
        f"t AS (SELECT sum(ssize)::DOUBLE AS total, least({M.BLOCK_TOKENS}, coalesce(min(ssize) FILTER (WHERE ssize > 0), {M.BLOCK_TOKENS})) AS b FROM s)",
        f"r0 AS (SELECT rank, ({M.MAX_EPOCHS} * ssize)::DOUBLE AS cap, {weights}[rank % {len(M.WEIGHTS)} + 1] AS w, NULL::DOUBLE AS target FROM s)",
    ]
    share = "(total - coalesce((SELECT sum(target) FROM r{0}), 0)) * w / (SELECT sum(w) FROM r{0} WHERE target IS NULL)"
    for k in range(1, rounds + 1):
        out.append(f"r{k} AS MATERIALIZED (SELECT rank, cap, w, CASE WHEN target IS NULL AND {share.format(k - 1)} > cap THEN cap ELSE target END AS target FROM r{k - 1}, t)")
    e = M.MAX_EPOCHS
    out += [
        f"g AS MATERIALIZED (SELECT rank, coalesce(target, {share.format(rounds)}) AS target FROM r{rounds}, t)",
        f"q AS (SELECT rank, target / (2 * unnest(range({e} * ssize // b)) + 1) AS quotient FROM g JOIN s USING (rank), t WHERE target > 0)",
        f"seats AS MATERIALIZED (SELECT rank, count(*) * any_value(b) AS words FROM (SELECT rank, row_number() OVER (ORDER BY quotient DESC, rank) AS k FROM q), t WHERE k <= total::BIGINT // b GROUP BY rank)",
        "p AS MATERIALIZED (SELECT d.*, s.rank, ssize, target, coalesce(words, 0) AS words, ('0x' || turn[1:8])::BIGINT % shards AS shard FROM d JOIN s ON d.source IS NOT DISTINCT FROM s.source JOIN g USING (rank) LEFT JOIN seats USING (rank))",
        "z AS MATERIALIZED (SELECT rank, shard, sum(size)::BIGINT AS zsize, any_value(words) AS words FROM p GROUP BY ALL)",
        f"zq AS (SELECT rank, shard, words, zsize / (2 * unnest(range({e} * zsize)) + 1) AS quotient FROM z WHERE zsize > 0)",
        f"quota AS MATERIALIZED (SELECT rank, shard, count(*) AS quota FROM (SELECT *, row_number() OVER (PARTITION BY rank ORDER BY quotient DESC, shard) AS k FROM zq) WHERE k <= words GROUP BY ALL)",
        "laid AS (SELECT p.*, zsize, coalesce(quota, 0) AS quota, coalesce(sum(size) OVER (PARTITION BY p.rank, p.shard ORDER BY turn, doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS before "
        "FROM p JOIN z ON z.rank = p.rank AND z.shard = p.shard LEFT JOIN quota ON quota.rank = p.rank AND quota.shard = p.shard)",
    ]
    taken = "CASE WHEN zsize = 0 THEN 0 ELSE quota // zsize * size + least(greatest(quota % zsize - before, 0), size) END"
    return f"WITH {', '.join(out)} SELECT doc_id, size, ssize AS source_size, round(target, 6) AS target, ({taken})::BIGINT AS taken FROM laid"


def divergence_sql() -> str:
    """Histograms in long form, joined with the sums of their language."""
    r = D.DivergenceRules()
    left, classes = "rest", []
    for k, (_, pattern) in enumerate(D.CLASSES):
        fewer = f"regexp_replace({left}, '{pattern.replace(chr(39), chr(39) * 2)}', '', 'g')"
        classes.append(f"({k}, length({left}) - length({fewer}))")
        left = fewer
    classes.append(f"({len(D.CLASSES)}, length({left}))")
    listed = ", ".join(f"('{lang}', {k}, '{w}')" for lang, words in r.common_words.items() for k, w in enumerate(words))
    distance = (
        "SELECT a.id, sqrt(greatest(sum(CASE WHEN x > 0 THEN x * log2(2 * x / (x + y)) ELSE 0 END + CASE WHEN y > 0 THEN y * log2(2 * y / (x + y)) ELSE 0 END) / 2, 0)) AS distance "
        "FROM (SELECT id, ref, bin, n / sum(n) OVER (PARTITION BY id) AS x FROM {0} QUALIFY sum(n) OVER (PARTITION BY id) > 0) a "
        "JOIN (SELECT ref, bin, sum(n) / sum(sum(n)) OVER (PARTITION BY ref) AS y FROM {1} GROUP BY ref, bin) b ON a.ref IS NOT DISTINCT FROM b.ref AND a.bin = b.bin GROUP BY a.id"
    )
    langs = ", ".join(f"'{x}'" for x in r.common_words)
    space = r"[\x20\x09-\x0D]"
    return " ".join(
        f"""WITH d AS MATERIALIZED (SELECT row_number() OVER () AS id, doc_id, coalesce(text, '') AS text, CASE WHEN lang IN ({langs}) THEN lang END AS ref, {_WORDS} AS words,
        regexp_replace(coalesce(text, ''), '{space}+', '', 'g') AS rest FROM documents),
        w AS MATERIALIZED (SELECT id, ref, unnest(words) AS word, generate_subscripts(words, 1) AS k FROM d),
        g AS (SELECT id, k, word || ' ' || lead(word) OVER o || ' ' || lead(word, 2) OVER o AS gram FROM w WINDOW o AS (PARTITION BY id ORDER BY k)),
        rep AS (SELECT id, count(DISTINCT k + j) AS n FROM (SELECT id, k, count(*) OVER (PARTITION BY id, gram) AS c FROM g WHERE gram IS NOT NULL), (VALUES (0), (1), (2)) t(j) WHERE c > 1 GROUP BY id),
        lines AS (SELECT id, count(*) - count(DISTINCT line) AS n FROM (SELECT id, unnest(string_split(text, chr(10))) AS line FROM d) WHERE regexp_matches(line, '[^\\x20\\x09-\\x0D]') GROUP BY id),
        lists AS (SELECT * FROM (VALUES {listed}) t(ref, bin, word)),
        ch AS MATERIALIZED (SELECT id, ref, unnest([{', '.join(f'struct_pack(bin := {x[1:-1].split(", ", 1)[0]}, n := ({x[1:-1].split(", ", 1)[1]})::DOUBLE)' for x in classes)}]) AS h FROM d),
        chars AS MATERIALIZED (SELECT id, ref, h.bin AS bin, h.n AS n FROM ch),
        hits AS (SELECT id, bin, count(*) AS n FROM w JOIN lists USING (ref, word) GROUP BY ALL),
        full_hits AS (SELECT d.id, l.ref, l.bin, coalesce(h.n, 0) AS n FROM d JOIN lists l ON l.ref = d.ref LEFT JOIN hits h ON h.id = d.id AND h.bin = l.bin),
        wordbins AS MATERIALIZED (SELECT * FROM full_hits UNION ALL SELECT d.id, any_value(d.ref), 99, len(any_value(words)) - sum(n) FROM d JOIN full_hits f ON f.id = d.id GROUP BY d.id),
        refchars AS (SELECT * FROM chars WHERE ref IS NOT NULL UNION ALL SELECT id, NULL, bin, n FROM chars),
        cd AS ({distance.format('chars', 'refchars')}), wd AS ({distance.format('wordbins', 'wordbins')}),
        f AS (SELECT doc_id, len(words)::BIGINT AS n_words, length(rest)::BIGINT AS word_chars, (length(rest) - length(regexp_replace(rest, '[#*$%&|<>]+', '', 'g')))::BIGINT AS n_symbols,
        coalesce(lines.n, 0)::BIGINT AS n_dup_lines, coalesce(rep.n, 0)::BIGINT AS n_repeat_words, cd.distance AS c, wd.distance AS w
        FROM d LEFT JOIN rep USING (id) LEFT JOIN lines USING (id) LEFT JOIN cd USING (id) LEFT JOIN wd USING (id)),
        v AS (SELECT *, n_words < {r.min_words} OR 100 * n_repeat_words > {r.max_repeat_percent} * n_words AS base_failed FROM f)
        SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, NOT base_failed
        AND NOT coalesce(word_chars >= {r.min_chars_for_distance} AND c > {r.max_char_distance}, false) AND NOT coalesce(n_words >= {r.min_words_for_distance} AND w > {r.max_word_distance}, false) AS kept,
        round(c, 6) AS char_distance, round(w, 6) AS word_distance FROM v""".split()
    )


ORACLE_SQL = {"op6_distribution_divergence": divergence_sql(), "op10_source_mixing": mixing_sql()}

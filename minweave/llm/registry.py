"""Queries of the corpus operators and their SQL twins."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

import corpus_pipeline
from minweave.llm.byte_bpe import op10_byte_bpe
from minweave.llm.doc_fingerprint import op2_fingerprint
from minweave.llm.license_scan import op5_license_scan
from minweave.llm.line_dedup import op1_line_dedup
from minweave.llm.packing import op6_packing
from minweave.llm.pii import op4_pii
from minweave.llm.quality import op3_quality
from minweave.llm.simhash_dedup import op7_simhash
from minweave.llm.toxicity import op9_toxicity
from minweave.llm.transport_stream import op8_transport_stream

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_line_dedup": op1_line_dedup,
    "op2_fingerprint": op2_fingerprint,
    "op3_quality": op3_quality,
    "op4_pii": op4_pii,
    "op5_license_scan": op5_license_scan,
    "op6_packing": op6_packing,
    "op7_simhash": op7_simhash,
    "op8_transport_stream": op8_transport_stream,
    "op9_toxicity": op9_toxicity,
    "op10_byte_bpe": op10_byte_bpe,
    "pipeline": corpus_pipeline.run,
}
ORACLES: dict[str, str] = {
    # lines by brute force over whole strings: all deletion variants, no hashes, no halves
    "op1_line_dedup": """
WITH s AS (SELECT doc_id, string_split(text, chr(10)) AS x FROM documents),
l AS (SELECT doc_id, unnest(x) AS raw, generate_subscripts(x, 1) AS no FROM s),
t AS (SELECT *, trim(raw, ' ' || chr(9) || chr(13)) AS line, doc_id * 1000000 + no AS pos FROM l),
d AS (SELECT line, min(pos) AS f FROM t WHERE line <> '' GROUP BY line),
w AS (SELECT line, f, string_split(line, ' ') AS w, len(string_split(line, ' ')) AS n FROM d WHERE len(string_split(line, ' ')) >= 8),
v AS (SELECT line, f, n, i, array_to_string(list_concat(w[1:i - 1], w[i + 1:]), ' ') AS k FROM (SELECT *, unnest(range(1, n + 1)) AS i FROM w)),
g AS (SELECT i, n, k, min(f) AS f FROM v GROUP BY ALL HAVING count(*) > 1),
near AS (SELECT v.f FROM v JOIN g USING (i, n, k) WHERE v.f > g.f UNION SELECT greatest(v.f, w.f) FROM v JOIN w ON w.line = v.k),
m AS (SELECT t.*, line <> '' AND t.pos <> coalesce(d.f, -1) AS exact, line <> '' AND t.pos = coalesce(d.f, -1) AND near.f IS NOT NULL AS gone FROM t LEFT JOIN d USING (line) LEFT JOIN near ON near.f = t.pos)
SELECT doc_id, sum((line <> '')::INT)::BIGINT AS n_lines, sum(exact::INT)::BIGINT AS n_exact, sum(gone::INT)::BIGINT AS n_near,
 sha256(coalesce(string_agg(raw, chr(10) ORDER BY no) FILTER (WHERE NOT exact AND NOT gone), '')) AS kept_sha256 FROM m GROUP BY doc_id
""",
}

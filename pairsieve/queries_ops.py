"""Queries: operators, formats, streams, with their twins."""

from __future__ import annotations

from pairsieve.operators import relational
from pairsieve.oracles import twin
from pairsieve.sources import corpora as C
from pairsieve.sources import formats
from pairsieve.streaming import pairs as ST

QUERIES = dict(relational.QUERIES) | dict(ST.QUERIES)
SQL = dict(relational.SQL)
for _form in ("csv", "json", "orc", "parquet"):
    QUERIES[f"op_format_{_form}"] = lambda s, d, f=_form: formats.round_trip(C.turn_pairs(s, d), f)
    SQL[f"op_format_{_form}"] = twin("SELECT * FROM turn_pairs", "turn_pairs")
QUERIES["op_format_tsv"] = lambda s, d: formats.round_trip(C.lag_pairs(s, d), "tsv").select("src", "tgt")
SQL["op_format_tsv"] = twin(r"SELECT regexp_replace(src, '[\t\r\n]', ' ', 'g') AS src, regexp_replace(tgt, '[\t\r\n]', ' ', 'g') AS tgt FROM lag_pairs", "lag_pairs")
QUERIES["op_sink_partitioned"] = lambda s, d: formats.round_trip(C.lines(s, d).select("line_id", "line", "lang"), "parquet", "lang")
SQL["op_sink_partitioned"] = twin("SELECT line_id, line, lang FROM lines", "lines")
SQL |= {
    "stream_filter": twin("SELECT pair_id FROM numbered WHERE msrc <> mtgt AND ssrc <> stgt AND num_ok AND len_ok", "numbered"),
    "stream_dedup": twin("SELECT DISTINCT sha256(msrc || chr(9) || mtgt) AS key1 FROM keyed", "keyed"),
    "stream_tumbling": "SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, event_type, count(*) AS n FROM events GROUP BY ALL",
    "stream_sliding": "SELECT start, event_type, count(*) AS n FROM (SELECT event_type, unnest([time_bucket(INTERVAL 30 MINUTE, ts), time_bucket(INTERVAL 30 MINUTE, ts) - INTERVAL 30 MINUTE]) AS start FROM events) GROUP BY ALL",
    "stream_session": "SELECT min(ts) AS start, user_id, count(*) AS n FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts) AS g FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, g",
    "stream_static_join": "SELECT event_id, c_mktsegment FROM events JOIN customer ON user_id = c_custkey",
    "stream_interval_join": "SELECT c.event_id AS click_id, p.event_id AS purchase_id FROM events c JOIN events p ON c.user_id = p.user_id AND c.event_type = 'click' AND p.event_type = 'purchase' AND p.ts >= c.ts AND p.ts <= c.ts + INTERVAL 1 HOUR",
    "stream_funnel": twin("SELECT CASE WHEN msrc = mtgt THEN 'identical' WHEN NOT num_ok THEN 'numbers' WHEN ssrc = stgt THEN 'identical_stripped' WHEN NOT len_ok THEN 'length' ELSE 'kept' END AS reason, count(*) AS pairs FROM numbered GROUP BY 1", "numbered"),
}

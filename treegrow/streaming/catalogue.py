"""The registered streaming queries: each drains the events file and returns what its sink holds."""

from __future__ import annotations

from pyspark.sql import functions as F

from treegrow.sources.tables import load
from treegrow.streaming import streams

_V = "CASE WHEN value < 100 THEN 'low' WHEN event_type IN ('error', 'click') THEN 'alert' ELSE 'normal' END"
#: Append mode keeps a window only when the watermark has passed its end, an hour behind the latest event.
_MARK = "(SELECT epoch_us(max(ts)) - 3600000000 FROM events)"


def _score(spark, sf):
    return streams.run(streams.score(streams.source(spark, sf)))


def _tumbling(spark, sf):
    return streams.run(streams.tumbling(streams.source(spark, sf)), "complete")


def _sliding(spark, sf):
    return streams.run(streams.sliding(streams.source(spark, sf)), "complete")


def _session(spark, sf):
    return streams.run(streams.sessions(streams.source(spark, sf)), "complete")


def _hist(spark, sf):
    return streams.run(streams.histogram(streams.source(spark, sf)), "complete")


def _dedup(spark, sf):
    return streams.run(streams.dedup(streams.source(spark, sf)))


def _static(spark, sf):
    return streams.run(streams.with_customers(streams.source(spark, sf), load(spark, sf, "customer")))


def _pair(spark, sf):
    return streams.run(streams.purchases_after_click(streams.source(spark, sf)))


def _prequential(spark, sf):
    seen: list[tuple[int, int, int]] = []
    streams.prequential(spark, streams.source(spark, sf), streams.VERDICT, "CASE WHEN value < 100 THEN 'low' ELSE 'normal' END", lambda *r: seen.append(r))
    return spark.createDataFrame(seen, "epoch long, n long, correct long").agg(F.sum("n").alias("n"), F.sum("correct").alias("correct"))


REGISTRY = {
    "stream_score": (_score, f"SELECT event_id, {_V} AS verdict FROM events"),
    "stream_tumbling": (_tumbling, f"SELECT epoch(date_trunc('day', ts))::BIGINT AS start, {_V} AS verdict, count(*) AS n FROM events GROUP BY ALL"),
    "stream_sliding": (_sliding, "SELECT (floor(epoch(ts) / 43200)::BIGINT - k) * 43200 AS start, event_type, count(*) AS n FROM events, (SELECT unnest([0, 1]) AS k) GROUP BY ALL"),
    "stream_session": (_session, "SELECT user_id, min(us) AS start, count(*) AS n FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY us ROWS UNBOUNDED PRECEDING) AS s FROM (SELECT user_id, epoch_us(ts) AS us, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY epoch_us(ts)) <= 21600000000 THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, s"),
    "stream_hist_state": (_hist, "SELECT event_type, floor(value)::BIGINT AS bin, count(*) AS n FROM events GROUP BY ALL"),
    "stream_dedup": (_dedup, "SELECT event_id, user_id FROM events"),
    "stream_static_join": (_static, "SELECT event_id, c_mktsegment, round(c_acctbal, 2) AS c_acctbal FROM events JOIN customer ON user_id = c_custkey"),
    "stream_stream_interval": (_pair, "SELECT a.event_id AS click_id, b.event_id AS purchase_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR WHERE a.event_type = 'click' AND b.event_type = 'purchase'"),
    "stream_prequential": (_prequential, f"SELECT count(*) AS n, count(*) FILTER (({_V}) = CASE WHEN value < 100 THEN 'low' ELSE 'normal' END) AS correct FROM events"),
}

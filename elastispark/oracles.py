"""SQL building blocks of the checks: the fleet's levels, long rows, verdicts and spaces, written for DuckDB."""

_EVENTS = """WITH ev AS (SELECT date_trunc('hour', ts) window_start, 'vm-'||event_type||'-'||(user_id % 8) element_id, event_type, user_id, "value", CAST(regexp_extract(props, '"k": *([0-9]+)', 1) AS INT) k FROM events{where})"""
_VM = """, vm AS (SELECT window_start, element_id, CASE event_type WHEN 'click' THEN 'load_balancer' WHEN 'signup' THEN 'data_controller' WHEN 'error' THEN 'data_node' ELSE 'event_worker' END parent_id,
CASE WHEN event_type IN ('signup','error') THEN 'data_end' ELSE 'event_processing' END topology, CAST(count(DISTINCT user_id) AS DOUBLE) activeConnections, CAST(count(*) AS DOUBLE) throughput, CAST(sum(1 + k % 10) AS DOUBLE) operations, avg("value") responseTime, avg("value") writeLatency, avg(k) cpuUsage, sum("value") sv FROM ev GROUP BY 1,2,3,4)"""
_LEVELS = """, unit AS (SELECT window_start, parent_id element_id, CAST(count(*) AS DOUBLE) numberOfVMs, count(*)*CAST(0.12 AS DOUBLE) costPerHour, CASE WHEN parent_id='load_balancer' THEN sum(activeConnections) END numberOfClients, avg(cpuUsage) cpuUsage, CASE WHEN parent_id='event_worker' THEN avg(responseTime) END responseTime, CASE WHEN parent_id='event_worker' THEN sum(throughput) END throughput, CASE WHEN parent_id='data_controller' THEN avg(writeLatency) END writeLatency FROM vm GROUP BY 1,2),
cluster AS (SELECT window_start, 'cluster-'||(CAST(right(element_id,1) AS INT) % 2) element_id, avg(cpuUsage) cpuUsage FROM vm GROUP BY 1,2),
topology AS (SELECT t.window_start, t.element_id, numberOfVMs, costPerHour, CASE WHEN t.element_id='event_processing' THEN c END numberOfClients, CASE WHEN t.element_id='event_processing' THEN costPerHour/c END costPerClientHour, CASE WHEN t.element_id='event_processing' THEN r END responseTime, CASE WHEN t.element_id='event_processing' THEN p END throughput FROM (SELECT window_start, topology element_id, CAST(count(*) AS DOUBLE) numberOfVMs, count(*)*CAST(0.12 AS DOUBLE) costPerHour FROM vm GROUP BY 1,2) t LEFT JOIN (SELECT window_start, max(numberOfClients) c, max(responseTime) r, max(throughput) p FROM unit GROUP BY 1) u USING (window_start)),
service AS (SELECT window_start, 'pilot' element_id, sum(numberOfVMs) numberOfVMs, sum(costPerHour) costPerHour, max(numberOfClients) numberOfClients, sum(costPerHour)/max(numberOfClients) costPerClientHour FROM topology GROUP BY 1)"""


def _melt(level: str, table: str, metrics: tuple[str, ...]) -> str:
    return " UNION ALL ".join(f"SELECT window_start, element_id, '{level}' level, '{m}' metric, {'1.0::DOUBLE' if level == 'VM' and m == 'numberOfVMs' else m} \"value\" FROM {table}" for m in metrics)


_LONG = ", long AS (SELECT * FROM (" + " UNION ALL ".join([
    _melt("VM", "vm", ("activeConnections", "throughput", "operations", "responseTime", "writeLatency", "cpuUsage", "numberOfVMs")),
    _melt("SERVICE_UNIT", "unit", ("numberOfVMs", "costPerHour", "numberOfClients", "cpuUsage", "responseTime", "throughput", "writeLatency")),
    _melt("VIRTUAL_CLUSTER", "cluster", ("cpuUsage",)),
    _melt("SERVICE_TOPOLOGY", "topology", ("numberOfVMs", "costPerHour", "numberOfClients", "costPerClientHour", "responseTime", "throughput")),
    _melt("SERVICE", "service", ("numberOfVMs", "costPerHour", "numberOfClients", "costPerClientHour")),
]) + ") WHERE \"value\" IS NOT NULL)"
_GATED = """, w AS (SELECT DISTINCT window_start FROM long), verdict AS (SELECT w.window_start, CASE WHEN costPerClientHour IS NULL THEN 'unknown' WHEN costPerClientHour <= {limit} THEN 'in' ELSE 'out' END verdict FROM w LEFT JOIN service USING (window_start)), gated AS (SELECT long.*, verdict FROM long JOIN verdict USING (window_start))"""
_SPACE = """, sp AS (SELECT element_id, level, metric, min("value") FILTER (WHERE verdict='in') AS "lower", max("value") FILTER (WHERE verdict='in') AS "upper", min("value") seen_lower, max("value") seen_upper, count(*) FILTER (WHERE verdict='in') n_in, count(*) FILTER (WHERE verdict='out') n_out, count(*) FILTER (WHERE verdict='unknown') n_unknown FROM gated GROUP BY 1,2,3), space AS (SELECT *, seen_lower < "lower" lower_binds, seen_upper > "upper" upper_binds FROM sp)"""
#: The thinned load, as a condition on event rows.
_THIN = " WHERE ((event_id * 2654435761) % 4294967296) / 4294967296.0::DOUBLE < (50.0::DOUBLE + 300.0::DOUBLE * exp(-(floor((epoch(ts) - epoch(TIMESTAMP '2024-01-01')) / 3600) - 360) * (floor((epoch(ts) - epoch(TIMESTAMP '2024-01-01')) / 3600) - 360) / 28800.0::DOUBLE)) / 350.0::DOUBLE"

#: Windows that a watermark of one hour has closed at the end of the events.
_CLOSED = " WHERE date_trunc('hour', ts) + INTERVAL 1 HOUR <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events)"

FLEET = _EVENTS.format(where="") + _VM
LEVELS = FLEET + _LEVELS
LONG = LEVELS + _LONG
GATED = LONG + _GATED.format(limit=0.75)
SPACE = GATED + _SPACE
LOADED = _EVENTS.format(where=_THIN) + _VM + _LEVELS + _LONG + _GATED.format(limit=0.55) + _SPACE
CONTROLS = " SELECT CASE level WHEN 'VM' THEN 'machines' WHEN 'SERVICE' THEN 'service' ELSE 'layers' END \"view\", count(*) metrics, count(*) FILTER (WHERE lower_binds) lower_bind, count(*) FILTER (WHERE upper_binds) upper_bind FROM space GROUP BY 1"
CLOSED = _EVENTS.format(where=_CLOSED) + _VM + _LEVELS + _LONG
CLOSED_SPACE = {limit: CLOSED + _GATED.format(limit=limit) + _SPACE for limit in (0.75, 0.55)}
#: When machines of the pilot come and go: id, time, add or remove.
SCALING = (
    ("vm-click-0", "2024-01-10", "remove"), ("vm-click-0", "2024-01-20", "add"), ("vm-view-1", "2024-01-15", "remove"), ("vm-purchase-2", "2024-01-08", "add"),
    ("vm-signup-3", "2024-01-05", "add"), ("vm-signup-3", "2024-01-06", "remove"), ("vm-signup-3", "2024-01-07", "add"), ("vm-signup-3", "2024-01-25", "remove"),
)
_CHANGES = "(VALUES " + ", ".join(f"('{e}', TIMESTAMP '{t}', '{a}')" for e, t, a in SCALING) + ") t(e, tm, a)"
_HELD = f""", lg AS (SELECT *, lead(tm) OVER (PARTITION BY e ORDER BY tm) nx, row_number() OVER (PARTITION BY e ORDER BY tm) nth FROM {_CHANGES}), held AS (SELECT e, tm f, nx t FROM lg WHERE a='add' UNION ALL SELECT e, NULL, tm FROM lg WHERE a='remove' AND nth=1),
vm AS (SELECT * FROM every_vm m WHERE NOT EXISTS (SELECT 1 FROM lg WHERE e=m.element_id) OR EXISTS (SELECT 1 FROM held WHERE e=m.element_id AND (f IS NULL OR m.window_start >= f) AND (t IS NULL OR m.window_start < t)))"""
SPACE_OF = _SPACE
SCALED = _EVENTS.format(where="") + _VM.replace(", vm AS", ", every_vm AS") + _HELD + _LEVELS
SCALED_SPACE = SCALED + _LONG + _GATED.format(limit=0.75) + _SPACE

"""Where workloads put themselves: a name, a function of (spark, sf_dir), and SQL if SQL can say it."""

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def workload(name: str, sql: str | None = None):
    def put(make):
        QUERIES[name] = make
        if sql is not None:
            ORACLES[name] = sql
        return make

    return put

"""The stateful processor alone, on a store that counts its calls."""

from pyspark.sql import Row

from audience.streaming import online


class Store:
    """One value and timers, of one user."""

    def __init__(self):
        self.value, self.timers, self.calls = None, set(), 0

    def getValueState(self, name, schema):
        return self

    def get(self):
        self.calls += 1
        return self.value

    def update(self, value):
        self.calls += 1
        self.value = value

    def registerTimer(self, t):
        self.calls += 1
        self.timers.add(t)

    def deleteTimer(self, t):
        self.calls += 1
        self.timers.remove(t)


class Clock:
    def __init__(self, ms):
        self.getCurrentWatermarkInMs = lambda: ms


def test_calls_do_not_grow_with_rows_and_ids_go_without_a_timer():
    store, p = Store(), online.Profile(cap=10, days=None, counter_days=400, horizon_us=2 * online.DAY_US)
    p.init(store)
    event = lambda i, day: Row(us=day * online.DAY_US, event_id=i, event_type="view", campaign_id=1, provider_id=0, category_id="")
    given = Row(us=0, event_id=0, event_type=online.ASSIGNED, campaign_id=-1, provider_id=2, category_id="A")
    (out,) = p.handleInputRows((7,), iter([event(i % 500, 1) for i in range(1000)] + [given] * 100), Clock(0))
    assert (out.user_id, out.counted, len(out.after), out.categories) == (7, 500, 10, [{"provider_id": 2, "category_id": "A"}]) and store.calls <= 4
    for day in range(2, 30):  # a user who never rests: the timer is put off each day
        (out,) = p.handleInputRows((7,), iter([event(1000 + day, day), event(1000 + day, day)]), Clock((day - 2) * 86_400_000))
        assert len(store.timers) == 1
    assert out.counted == 528 and len(store.value[1]) == 3

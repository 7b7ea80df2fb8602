"""Table functions over ordered partitions."""

from __future__ import annotations

from pyspark.sql.functions import udtf


@udtf(returnType="user_id bigint, event_id bigint")
class sequence_matches:  # noqa: N801  called like a function
    """Events that end a sequence of kinds for their user; `steps` are kinds in order, parted by semicolons.

    Rows of a partition arrive one by one in its order: however many there are, the state is how far the user has come.
    """

    def __init__(self):
        self.reached = 0

    def eval(self, row, steps: str):
        kinds = steps.split(";")
        kind, reached = row["event_type"], self.reached
        if reached < len(kinds) - 1:
            self.reached += kind == kinds[reached]
        elif kind == kinds[-1]:
            yield row["user_id"], row["event_id"]

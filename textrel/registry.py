"""Every query of the library by name, with its oracle where SQL can express it."""

from __future__ import annotations

from textrel.queries import relational, soft, streams

QUERIES: dict = {**soft.QUERIES, **relational.QUERIES, **streams.QUERIES}
ORACLES: dict = {**soft.ORACLES, **relational.ORACLES, **streams.ORACLES}

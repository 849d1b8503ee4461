"""Support counting: one class for each formulation."""

from rulemill.counting.enumerating import EnumerateFiltered, EnumerateJoin, EnumerateTally, StoredBaskets
from rulemill.counting.relational import DoubleGroup, MultiwayJoin, ParentPair, PrefixCascade, RowWalk
from rulemill.counting.tidlist import TidList

COUNTERS = {c.name: c for c in (MultiwayJoin, ParentPair, PrefixCascade, DoubleGroup, EnumerateJoin, EnumerateTally, EnumerateFiltered, StoredBaskets, TidList, RowWalk)}

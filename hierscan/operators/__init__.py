"""Windows, nearest-window joins, grouping, hierarchy, scoring and the detector."""

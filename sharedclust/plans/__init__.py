"""Task groups, planning, the iteration loop, the cost model and the SQL that checks results."""

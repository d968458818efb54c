"""Join chains and schedules."""

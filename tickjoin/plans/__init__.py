"""Space partitioning, planning, the tick loop and updates."""

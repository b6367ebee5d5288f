"""Growing graphs: snapshots from event streams."""

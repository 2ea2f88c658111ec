"""pathunion: workloads."""

"""pathunion: baselines."""

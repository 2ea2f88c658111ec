"""pathunion: plans."""

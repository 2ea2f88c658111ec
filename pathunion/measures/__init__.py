"""pathunion: measures."""

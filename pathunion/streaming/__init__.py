"""pathunion: streaming."""

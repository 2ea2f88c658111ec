"""pathunion: lang."""

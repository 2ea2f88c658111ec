"""pathunion: operators."""

"""pathunion: automata."""

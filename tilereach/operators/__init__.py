"""Loading by tile, packed timetables, the expansions and their answers."""

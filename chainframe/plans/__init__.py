"""How chains run: driver loops, materialization, planning, measures."""

"""Reading, writing, and dealing tables out over sites."""

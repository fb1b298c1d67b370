"""Tables, update logs, schedules, as-of relations and sinks."""

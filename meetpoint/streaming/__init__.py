"""Groups from windows of an event stream."""

"""Tables, reads adapters and derived inputs."""

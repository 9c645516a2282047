"""python -m stx.shell: an interactive session with the engine loaded."""

from stx.cli import main

if __name__ == "__main__":
    main(["shell"])

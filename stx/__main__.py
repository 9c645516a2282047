import sys

from stx.cli import main

sys.exit(main())
